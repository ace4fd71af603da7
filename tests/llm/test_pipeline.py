"""The pipeline against brute force, its stages on awkward rows, and the registered queries."""

import corpus_pipeline
import pytest
from pyspark.sql import functions as F
from test_copies import plain_duplicates, plain_pairs

from rankfuse.llm import bpe, decontam, queries, toxicity


@pytest.fixture(scope="module")
def small(spark, tmp_path_factory):
    """A folder of small tables with planted cases."""
    folder = str(tmp_path_factory.mktemp("tables"))
    src = "/root/testdata/sf0.001"
    docs = spark.read.parquet(f"{src}/documents.parquet").where("length(text) < 3000").orderBy("doc_id").limit(70)
    bench = spark.read.parquet(f"{src}/benchmark.parquet")
    item = bench.orderBy("item_id").first()["text"]
    base = docs.where("length(text) > 600").first()["text"]
    extra = [(10001, base, "en", "s", len(base)), (10002, base.replace(" the ", " xthex ", 2), "en", "s", 1), (10003, "Some lead text here.\n" + item + "\nAnd more text after it.", "en", "s", 1), (10004, None, None, None, None), (10005, "", "en", "s", 0)]
    docs = docs.unionByName(spark.createDataFrame(extra, docs.schema))
    docs.coalesce(2).write.parquet(f"{folder}/documents.parquet")
    bench.write.parquet(f"{folder}/benchmark.parquet")
    spark.read.parquet(f"{src}/labels.parquet").write.parquet(f"{folder}/labels.parquet")
    return folder


def test_pipeline_against_brute_force(spark, small):
    docs = spark.read.parquet(f"{small}/documents.parquet")
    model = toxicity.train(docs, spark.read.parquet(f"{small}/labels.parquet"))
    toxic = {r["doc_id"] for r in toxicity.offending(docs, model).collect()}
    rows = {r["doc_id"]: r["text"] for r in docs.collect() if r["doc_id"] not in toxic}
    gone = {(d, i) for d, i, *_ in plain_duplicates(list(rows.items()))}
    left = {}
    for d, t in rows.items():
        keep = None if t is None else [x for i, x in enumerate(t.split("\n")) if (d, i) not in gone]
        if t is None or len(keep) > t.count("\n") or any(keep):
            left[d] = t if t is None else "\n".join(keep)
    links = plain_pairs(list(left.items()), 0.5)
    parent = {d: d for d in left}

    def root(d):
        while parent[d] != d:
            d = parent[d]
        return d

    for a, b in links:
        parent[max(root(a), root(b))] = min(root(a), root(b))
    left = {d: t for d, t in left.items() if root(d) == d}
    items = [decontam.normal_text(r["text"]) for r in spark.read.parquet(f"{small}/benchmark.parquet").collect()]
    clean = {}
    for d, t in left.items():
        body = decontam.normal_text(t) if t else b""
        if not any(decontam.best_match(i, body, decontam.allowed(len(i), decontam.EDIT_RATE)) for i in items if body):
            clean[d] = t
    out = {r["doc_id"]: r for r in corpus_pipeline.run(spark, small).collect()}
    assert set(out) == set(clean)
    coder = bpe.Coder(open(bpe.DEFAULT_VOCABULARY, "rb").read())
    import pyarrow as pa

    from rankfuse.llm import bytescan as B

    for d, t in clean.items():
        want = None if t is None else coder.encode_block(next(B.blocks(pa.array([t]), 1 << 30)))[0].tolist()
        assert out[d]["token_ids"] == want
    assert 10001 not in out and 10004 in out and 10005 in out


def test_stages_keep_columns_and_take_awkward_rows(spark, small, awkward):
    docs = awkward
    for name, stage in corpus_pipeline.STAGES[:-1]:
        got = stage(spark, docs, small)
        assert got.columns == docs.columns, name
        ids = {r["doc_id"] for r in got.select("doc_id").collect()}
        assert {1, 2, 3, 4, 5, 6, None} <= ids, name
        docs = spark.createDataFrame(got.collect(), got.schema)
    assert corpus_pipeline.STAGES[-1][1](spark, docs, small).count() == docs.count() == awkward.count() - 1


def test_stages_take_empty_tables(spark, small, nothing):
    for name, stage in corpus_pipeline.STAGES:
        assert stage(spark, nothing, small).collect() == [], name


def test_stage_names_and_queries():
    assert [n for n, _ in corpus_pipeline.STAGES] == ["toxicity", "line_dedup", "ngram_jaccard", "decontamination", "bpe"]
    for n in range(1, 11):
        assert sum(q.startswith(f"op{n}_") for q in queries.QUERIES) == 1
    import __spark_entry__ as e

    assert set(queries.QUERIES) | {"pipeline"} <= set(e.queries())


@pytest.mark.parametrize("name", list(queries.QUERIES))
def test_every_query_runs(spark, sf_dir, name):
    df = queries.QUERIES[name](spark, sf_dir.replace("sf0.001", "sf0.01"))
    assert df.select(F.count(F.lit(1))).first()[0] > 0
