"""The study's experiments on the given tables: ``python -m rankfuse.experiments <sf_dir> [E0 E1 ...]``."""
