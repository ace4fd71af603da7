"""Ranked-join operators: bulk rounds over DataFrames, and a row-at-a-time tier that counts exactly."""
