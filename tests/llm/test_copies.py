"""Line deduplication, Jaccard groups, benchmark leaks and language-model scores, against brute force."""

import random
import re
import time
import tracemalloc

import corpus_pipeline
import numpy as np
import pyarrow as pa
import pytest
from comparing import rows_equal

from rankfuse.llm import decontam, jaccard, linededup, lm, queries


def edits(a: bytes, b: bytes) -> int:
    return linededup._small(list(a), list(b))


def changed(rng, text, n, letters="abcdefgh "):
    s = list(text)
    for _ in range(n):
        p, o = rng.randrange(len(s)), rng.randrange(3)
        if o == 0:
            s[p] = rng.choice(letters)
        elif o == 1:
            s.insert(p, rng.choice(letters))
        elif len(s) > 1:
            del s[p]
    return "".join(s)


# lines ----------------------------------------------------------------------


@pytest.mark.parametrize("limit", [1, 2, 3, 5, 12])
def test_banded_distance(limit):
    rng = random.Random(limit)
    a, b = [], []
    for _ in range(400):
        x = "".join(rng.choice("ab") for _ in range(rng.randint(0, 60)))
        a.append(x.encode())
        b.append(changed(rng, x, rng.randint(0, limit + 2), "abc").encode() if x else b"ab")
    want = [min(edits(x, y), limit + 1) for x, y in zip(a, b, strict=True)]
    assert linededup.banded(a, b, limit).tolist() == want


def test_long_lines_among_short_ones_take_bounded_memory():
    """The lines of a part are laid out as long as its longest; a few long ones must not stretch thousands."""
    rng = random.Random(5)
    a, b = [], []
    for n in [60] * 1500 + [20_000] * 6:
        x = rng.choices("abcdefgh", k=n)
        y = list(x)
        y[2], y[-3] = "#", "%"
        a.append("".join(x).encode())
        b.append("".join(y).encode())
    tracemalloc.start()
    got = linededup.banded(a, b, 2)
    peak = tracemalloc.get_traced_memory()[1]
    tracemalloc.stop()
    assert set(got.tolist()) == {2} and peak < 60 << 20


@pytest.mark.parametrize("limit", [0, 1, 2, 4])
def test_segments_miss_no_pair(limit):
    rng = random.Random(10 + limit)
    for _ in range(300):
        x = "".join(rng.choice("abcd") for _ in range(rng.randint(16, 50)))
        y = changed(rng, x, rng.randint(0, limit), "abcd")
        if x == y or len(y) < 16 or edits(x.encode(), y.encode()) > limit:
            continue
        data = np.frombuffer((x + y).encode(), np.uint8)
        keys, ids = linededup.segment_keys(data, np.array([0, len(x)]), np.array([len(x), len(x) + len(y)]), np.array([2, 4], np.uint64), limit)
        order = np.argsort(keys, kind="stable")
        assert any(len(p) for p in linededup._pairs(keys[order], ids[order]))


def plain_duplicates(docs, limit=2, min_bytes=16):
    """Near repeats of lines of ``min_bytes`` and more, exact ones of shorter lines."""
    places = sorted({(d, i, line) for d, t in docs if d is not None and t is not None for i, line in enumerate(t.split("\n")) if line})
    out = set()
    for n, (d, i, line) in enumerate(places):
        for e, j, other in places[:n]:
            most = limit if min(len(line.encode()), len(other.encode())) >= min_bytes else 0
            if (e, j) != (d, i) and abs(len(line) - len(other)) <= most and (x := edits(line.encode(), other.encode())) <= most:
                out.add((d, i, e, j, x))
                break
    return out


def test_lines_against_brute_force(spark):
    rng = random.Random(7)
    pool = ["".join(rng.choice("abcdefgh ") for _ in range(rng.randint(10, 45))) for _ in range(40)]
    docs = [(d, "\n".join(changed(rng, rng.choice(pool), rng.choice([0, 0, 1, 2, 3, 4])) for _ in range(rng.randint(0, 9)))) for d in range(40)]
    df = spark.createDataFrame(docs, "doc_id bigint, text string").repartition(5)
    got = {tuple(r) for r in linededup.duplicates(df).select("doc_id", "line_no", "kept_doc_id", "kept_line_no", "distance").collect()}
    assert got == plain_duplicates(docs)
    left = {r["doc_id"]: r["text"] for r in linededup.remove(df, linededup.duplicates(df)).collect()}
    gone = {(g[0], g[1]) for g in got}
    for d, t in docs:
        keep = [line for i, line in enumerate(t.split("\n")) if (d, i) not in gone]
        lost = len(keep) <= t.count("\n")
        assert left.get(d) == ("\n".join(keep) if not lost or any(keep) else None)


def test_lines_equal_sql(spark, sf_dir, duck):
    rows_equal(queries.repeated_lines(spark, sf_dir), duck, queries.ORACLE_SQL["op2_repeated_lines"])


def test_short_repeats_go(spark):
    docs = spark.createDataFrame([(1, "Home\n日本語\n\na line that is long enough"), (2, "日本語\nHome\n\nHame, another long line"), (3, "a line that is long enouch\nHome")], "doc_id bigint, text string")
    got = linededup.duplicates(docs)
    assert sorted(map(tuple, got.collect())) == [(2, 0, 1, 1, 0), (2, 1, 1, 0, 0), (3, 0, 1, 3, 1), (3, 1, 1, 0, 0)]
    stage = corpus_pipeline.repeated_lines_go(spark, docs, "")
    assert {r["doc_id"]: r["text"] for r in stage.collect()}[2] == "\nHame, another long line"


def test_documents_keep_their_short_lines(spark):
    licence = "This work may be copied freely."
    docs = spark.createDataFrame([(1, licence), (2, licence + "\nred\nblue"), (3, licence + "\nred\n"), (4, licence)], "doc_id bigint, text string")
    left = {r["doc_id"]: r["text"] for r in corpus_pipeline.repeated_lines_go(spark, docs, "").collect()}
    assert left == {1: licence, 2: "red\nblue"}


def test_lines_of_one_template(spark, monkeypatch):
    rng = random.Random(9)
    docs = [(d, f"The answer to question {rng.randint(0, 99):05d}{rng.choice('abc') * rng.randint(0, 2)} is here.") for d in range(70)]
    df = spark.createDataFrame(docs, "doc_id bigint, text string")
    want = plain_duplicates(docs)
    monkeypatch.setattr(linededup, "HOT_PAIRS", 50)
    monkeypatch.setattr(linededup, "BLOCK_ROWS", 11)
    assert {tuple(r) for r in linededup.duplicates(df).select("doc_id", "line_no", "kept_doc_id", "kept_line_no", "distance").collect()} == want


def test_line_candidates_beyond_the_broadcast(spark, sf_dir, monkeypatch):
    docs = spark.read.parquet(f"{sf_dir}/documents.parquet")
    want = set(map(tuple, linededup.duplicates(docs).collect()))
    monkeypatch.setattr(linededup, "BROADCAST_BYTES", 0)
    monkeypatch.setattr("rankfuse.llm.frames.BROADCAST_BYTES", 0)
    assert set(map(tuple, linededup.duplicates(docs).collect())) == want


def test_line_edges(spark, awkward, nothing):
    dup = linededup.duplicates(awkward)
    assert dup.collect() == []  # repeated rows share their places
    assert sorted(map(str, linededup.remove(awkward, dup).collect())) == sorted(map(str, awkward.collect()))
    assert linededup.duplicates(nothing).collect() == []
    assert linededup.remove(nothing, linededup.duplicates(nothing)).columns == nothing.columns
    two = spark.createDataFrame([(1, "the very same long line\nshort"), (2, "the very same long line"), (None, "the very same long line"), (3, "short\nshort"), (4, "the very same long lime")], "doc_id bigint, text string")
    got = linededup.duplicates(two)
    assert sorted((r["doc_id"], r["kept_doc_id"], r["distance"]) for r in got.collect()) == [(2, 1, 0), (3, 1, 0), (3, 1, 0), (4, 1, 1)]
    assert sorted(str(r["doc_id"]) for r in linededup.remove(two, got).collect()) == ["1", "None"]
    with pytest.raises(ValueError):
        linededup.duplicates(two, limit=9)


# near copies ----------------------------------------------------------------


def grams(text, n=3):
    w = re.findall(r"\w+", text.lower())
    return {tuple(w[i : i + n]) for i in range(len(w) - n + 1)} if len(w) >= n else ({tuple(w)} if w else set())


def plain_pairs(docs, threshold):
    sets = [(d, grams(t)) for d, t in docs if d is not None and t]
    return {(a, b): len(x & y) / len(x | y) for i, (a, x) in enumerate(sets) for b, y in sets[i + 1 :] if a != b and x and y and len(x & y) / len(x | y) >= threshold}


def copies(seed=1, bases=25, per=6):
    rng = random.Random(seed)
    words = ["".join(rng.choice("abcdefghij") for _ in range(4)) for _ in range(400)]
    docs = []
    for _ in range(bases):
        base = [rng.choice(words) for _ in range(rng.randint(3, 120))]
        for _ in range(rng.randint(1, per)):
            docs.append(" ".join(rng.choice(words) if rng.random() < rng.choice([0, 0.02, 0.1, 0.2]) else w for w in base))
    rng.shuffle(docs)
    return list(enumerate(docs))


def test_pairs_recall_and_exactness(spark):
    docs = copies()
    df = spark.createDataFrame(docs, "doc_id bigint, text string").repartition(4)
    want = plain_pairs(docs, jaccard.THRESHOLD)
    got = {(r["a"], r["b"]): r["jaccard"] for r in jaccard.pairs(df).collect()}
    assert all(p in want and got[p] == pytest.approx(want[p]) for p in got)
    assert len(got) >= 0.95 * len(want)


def _components(n, pairs):
    parent = list(range(n))

    def root(i):
        while parent[i] != i:
            i = parent[i]
        return i

    for a, b in pairs:
        parent[max(root(a), root(b))] = min(root(a), root(b))
    return [root(i) for i in range(n)]


def test_groups_against_brute_force(spark):
    docs = copies(2, 30, 8)
    df = spark.createDataFrame(docs, "doc_id bigint, text string").repartition(4)
    want = plain_pairs(docs, jaccard.THRESHOLD)
    group = {d: g for g, ids in ((r["group_id"], r["doc_ids"]) for r in jaccard.groups(df).collect()) for d in ids}
    together = sum(group.get(a, a) == group.get(b, b) for a, b in want)
    assert together >= 0.95 * len(want)
    full = _components(len(docs), want)
    assert all(full[d] == full[g] for d, g in group.items())  # no group joins what brute force keeps apart
    kept = {r["doc_id"] for r in jaccard.thin(df).collect()}
    assert kept == {d for d, _ in docs if group.get(d, d) == d}


def test_large_subtrees_leave_their_task(spark, monkeypatch):
    docs = copies(3, 3, 30)
    df = spark.createDataFrame(docs, "doc_id bigint, text string").repartition(3)
    want = {tuple(r["doc_ids"]) for r in jaccard.groups(df).collect()}
    monkeypatch.setattr(jaccard, "HOT", 3)
    monkeypatch.setattr(jaccard, "BLOCK_DOCS", 2)
    monkeypatch.setattr(jaccard, "FAN", 2)
    assert {tuple(r["doc_ids"]) for r in jaccard.groups(df).collect()} == want
    full = _components(len(docs), plain_pairs(docs, jaccard.THRESHOLD))
    assert all(full[i] == full[ids[0]] for ids in want for i in ids)


def test_labels_sort_like_a_trie():
    rng = np.random.default_rng(2)
    value = np.sort(rng.integers(0, 2**63, 300, dtype=np.uint64))
    sig = jaccard.signatures(value, np.arange(0, 300, 10))
    sig[:, 1] = sig[:, 0]
    sig[3, 1] += 1  # the fourth min-hash of the first tree differs
    label = jaccard.labels(sig)
    below = [np.uint64(b) for b in jaccard.BELOW]
    assert label[0, 0] >> below[2] == label[1, 0] >> below[2] and label[0, 0] != label[1, 0]
    assert (label[0, 1:] == label[1, 1:]).all()
    sketch = jaccard.sketches(label)
    assert jaccard.agreement(sketch[0], sketch[1]) > 0.98 and abs(jaccard.agreement(sketch[2], sketch[3])) < 0.3


def test_ids_that_are_not_integers_are_refused(spark):
    with pytest.raises(TypeError, match="integer ids"):
        jaccard.groups(spark.createDataFrame([("a", "b")], "doc_id string, text string"))


def test_components_of_long_chains(spark):
    chain = [(i, i + 1) for i in range(200)] + [(1000, 1001), (1000, 1002)]
    got = {r["node"]: r["root"] for r in jaccard.components(spark.createDataFrame(chain, "a bigint, b bigint")).collect()}
    assert all(got[i] == 0 for i in range(201)) and got[1001] == got[1002] == got[1000] == 1000


def test_jaccard_edges(spark, awkward, nothing):
    assert jaccard.groups(awkward).collect() == [] and jaccard.groups(nothing).collect() == []
    thin = jaccard.thin(awkward)
    assert thin.columns == awkward.columns and thin.count() == awkward.count() - 1  # the repeated row
    assert jaccard.thin(nothing).collect() == []
    docs = spark.createDataFrame([(5, "a b"), (2, "A, b!"), (None, "a b"), (9, "b a"), (7, ""), (8, None), (6, "x"), (3, "x")], "doc_id bigint, text string")
    assert sorted(tuple(r["doc_ids"]) for r in jaccard.groups(docs).collect()) == [(2, 5), (3, 6)]
    assert sorted(str(r["doc_id"]) for r in jaccard.thin(docs).collect()) == ["2", "3", "7", "8", "9", "None"]


# benchmark leaks --------------------------------------------------------------


def _prose(rng, n):
    return " ".join("".join(rng.choice("etaoinshrdlu") for _ in range(rng.randint(2, 8))) for _ in range(n))


def test_substring_match_against_plain():
    rng = random.Random(3)
    for _ in range(150):
        item = "".join(rng.choice("abc") for _ in range(rng.randint(5, 30))).encode()
        region = ("".join(rng.choice("abc") for _ in range(rng.randint(0, 10))) + changed(rng, item.decode(), rng.randint(0, 4), "abc") + "".join(rng.choice("abc") for _ in range(rng.randint(0, 10)))).encode()
        best = min(edits(item, region[a:b]) for a in range(len(region) + 1) for b in range(a, len(region) + 1))
        found = decontam.best_match(item, region, 30)
        assert found[0] == best and edits(item, region[found[1] : found[2]]) == best
        assert decontam.best_match(item, region, best - 1) is None


def test_planted_items_are_found(spark):
    rng = random.Random(4)
    items = [(i, _prose(rng, rng.randint(8, 60))) for i in range(30)]
    docs, truth = [], set()
    for d in range(120):
        body = _prose(rng, rng.randint(0, 150))
        if d % 2:
            i, text = rng.choice(items)
            allowed = decontam.allowed(len(decontam.normal_text(text)), decontam.EDIT_RATE)
            p = rng.randint(0, len(body))
            body = body[:p] + ". " + changed(rng, text, rng.randint(0, allowed)).upper() + "! " + body[p:]
            truth.add((d, i))
        docs.append((d, body))
    df, bench = spark.createDataFrame(docs, "doc_id bigint, text string"), spark.createDataFrame(items, "item_id bigint, text string")
    rows = decontam.leaks(df, bench).collect()
    got = {(r["doc_id"], r["item_id"]) for r in rows}
    assert len(got & truth) >= 0.95 * len(truth) and got <= truth
    texts, normal = dict(docs), {i: decontam.normal_text(t) for i, t in items}
    for r in rows:
        part = texts[r["doc_id"]].encode()[r["start"] : r["end"]].decode()
        assert edits(decontam.normal_text(part), normal[r["item_id"]]) <= max(r["distance"], decontam.allowed(len(normal[r["item_id"]]), decontam.EDIT_RATE))


def test_passing_over_windows_loses_nothing(spark):
    rng = random.Random(6)
    items = [(i, _prose(rng, 12)) for i in range(6)]
    docs = [(d, _prose(rng, 10) + " " + changed(rng, items[d % 6][1], 4) + " " + _prose(rng, 10)) for d in range(18)]
    df, bench = spark.createDataFrame(docs, "doc_id bigint, text string"), spark.createDataFrame(items, "item_id bigint, text string")
    some = {tuple(r)[:2] for r in decontam.leaks(df, bench).collect()}
    every = {tuple(r)[:2] for r in decontam.leaks(df, bench, everywhere=True).collect()}
    assert every <= some


def test_bit_sampling_reaches_its_recall():
    rng = random.Random(8)
    texts = [decontam.normal_text(_prose(rng, rng.randint(4, 40))) for _ in range(80)]
    x = decontam.build(list(range(80)), texts)
    near = [decontam._edited(t, int(e), rng) for _ in range(5) for t, e in zip(texts, x.edits, strict=True)]
    of = np.tile(np.arange(80), 5)
    assert decontam.meet(x, near, of).mean() >= 0.97
    far = [texts[(i + 7) % 80] for i in range(80)]
    assert decontam.meet(x, far, np.arange(80)).mean() < 0.5


def test_tables_alone_find_the_items():
    """All windows probe the tables, with nothing passed over before."""
    rng = random.Random(12)
    items = [_prose(rng, rng.randint(3, 25)) for _ in range(12)]
    x = decontam.build(list(range(12)), [decontam.normal_text(t) for t in items])
    rows, truth = [], set()
    for d in range(60):
        i = rng.randrange(12)
        rows.append(_prose(rng, 6) + ". " + changed(rng, items[i], int(x.edits[i]), "etaoin") + " " + _prose(rng, 6))
        truth.add((d, i))
    every = {f[:2] for f in decontam.search(x, pa.array(rows), True)}
    assert every <= truth and len(every) >= 0.95 * len(truth)
    assert {f[:2] for f in decontam.search(x, pa.array(rows))} >= every


def test_short_items_keep_more_pieces_than_edits():
    rng = random.Random(13)
    for n in [*range(8, 45), 1000, 1025, 5000]:
        t = (_prose(rng, n)[:n]).encode()
        x = decontam.build([1], [t.strip()[:n]])
        assert (x.need >= 1).all() and (x.most <= x.size // 6).all()
        assert x.size.sum() == len(x.texts[0]) and x.size.max() <= decontam.WINDOW
    x = decontam.build([1], [b"what is the tall tree"])
    assert [f[:2] for f in decontam.search(x, pa.array(["so whxt is the txll tree then"]))] == [(0, 1 - 1)]


def test_an_item_of_any_length(spark):
    rng = random.Random(14)
    long = _prose(rng, 6000)  # 36 KB among short ones
    items = spark.createDataFrame([("long", long), ("short", _prose(rng, 12)), ("other", "a few words only")], "item_id string, text string")
    docs = spark.createDataFrame([(1, "lead " + long + " tail"), (2, _prose(rng, 300)), (3, changed(rng, long, 30, "etaoin"))], "doc_id bigint, text string")
    got = sorted((r["doc_id"], r["item_id"]) for r in decontam.leaks(docs, items).collect())
    assert got == [(1, "long"), (3, "long")]
    big = _prose(rng, 170000)[:1000000].encode()
    x = decontam.build([1, 2], [big, b"a few words only"])
    assert len(x.item) > 900 and max(len(s.value) for s in x.seeds) < 130000


def test_leak_edges(spark, awkward, nothing):
    bench = spark.createDataFrame([(1, "Same row twice and a second line here"), (2, None), (3, "tiny"), (4, "Same row twice and a second line here")], "item_id bigint, text string")
    rows = decontam.leaks(awkward, bench).collect()
    assert sorted((r["doc_id"], r["item_id"], r["distance"]) for r in rows) == [(4, 1, 0), (4, 1, 0), (4, 4, 0), (4, 4, 0)]
    left = decontam.reject(awkward, bench)
    assert left.columns == awkward.columns and left.count() == awkward.count() - 2
    assert decontam.leaks(nothing, bench).collect() == [] and decontam.leaks(awkward, bench.limit(0)).collect() == []
    assert decontam.reject(awkward, bench.limit(0)).count() == awkward.count()


# language model ----------------------------------------------------------------


def plain_scores(texts):
    words = [re.findall(r"\w+", (t or "").lower()) for t in texts]
    one, two = {}, {}
    for w in words:
        for i, x in enumerate(w):
            one[x] = one.get(x, 0) + 1
            if i:
                two[(w[i - 1], x)] = two.get((w[i - 1], x), 0) + 1
    level = lambda c: c.bit_length()
    total = sum(one.values())
    out = []
    for w in words:
        logs = lm.word_log2(np.zeros(len(w)), np.array([level(one[x]) for x in w], np.uint8), np.array([level(two[(w[i - 1], x)]) if i else 0 for i, x in enumerate(w)], np.uint8), total) if w else np.zeros(0)
        out.append((len(w), float(logs.sum())))
    return out


def test_scores_against_plain_counts(spark, sf_dir):
    docs = spark.read.parquet(f"{sf_dir}/documents.parquet").orderBy("doc_id")
    rows = docs.collect()
    want = plain_scores([r["text"] for r in rows])
    got = {r["doc_id"]: r for r in lm.scores(docs).collect()}
    off = [abs(got[r["doc_id"]]["log2_prob"] - s) / max(1, n) for r, (n, s) in zip(rows, want, strict=True) if n]
    assert all(got[r["doc_id"]]["n_words"] == n for r, (n, _) in zip(rows, want, strict=True))
    assert np.mean(off) < 0.1  # false positives of the filter are all that differs


def test_filter_never_errs_downwards():
    rng = np.random.default_rng(1)
    ids = np.unique(rng.integers(1, 2**63, 5000, dtype=np.uint64))
    counts = rng.integers(1, 40, len(ids))
    shards = 4
    part = lm.shard_of(ids, shards)
    f = lm.Filter(shards, {s: lm.build_shard(ids[part == s], counts[part == s]) for s in range(shards)})
    level = f.levels(ids)
    exact = np.frexp(counts.astype(float))[1]
    assert (level >= exact).all() and (level > exact).mean() < 0.03
    other = rng.integers(1, 2**63, 5000, dtype=np.uint64)
    assert (f.levels(other) > 0).mean() < 0.03


def test_without_broadcast_the_scores_are_the_same(spark, sf_dir):
    docs = spark.read.parquet(f"{sf_dir}/documents.parquet").limit(60).unionByName(spark.createDataFrame([(None, None, "en", "s", 1), (900, "", "en", "s", 0)], "doc_id bigint, text string, lang string, source string, n_chars bigint"))
    docs = spark.createDataFrame(docs.collect(), docs.schema)
    a = sorted(map(str, lm.scores(docs).collect()))
    b = sorted(map(str, lm.scores(docs, broadcast_limit=0).collect()))
    assert a == b and len(a) == 62


def test_without_broadcast_over_files_and_another_corpus(spark, sf_dir, tmp_path, monkeypatch):
    """Many small chunks; a table of files is scored as it lies, others are written first; n-grams that the corpus lacks."""
    monkeypatch.setattr(lm, "FLUSH_BYTES", 20_000)
    monkeypatch.setattr(lm, "SHARD_BYTES", 50_000)
    docs = spark.read.parquet(f"{sf_dir}/documents.parquet")
    some = docs.where("doc_id % 3 > 0")
    assert lm._plain_scan(lm.only(docs, doc_id="doc_id", text="text")) and not lm._plain_scan(some) and not lm._plain_scan(docs.selectExpr("doc_id", "upper(text) AS text"))
    for d, corpus in ((docs, None), (docs, some), (some, None), (some, docs.where("doc_id % 5 = 0")), (docs, docs.limit(0))):
        a = sorted(map(str, lm.scores(d, corpus).collect()))
        assert a == sorted(map(str, lm.scores(d, corpus, broadcast_limit=-1).collect()))


def test_without_broadcast_time_follows_the_input(spark, tmp_path):
    rng = random.Random(3)
    words = ["".join(rng.choices("abcdefghij", k=5)) for _ in range(5000)]
    spark.createDataFrame([(i, " ".join(rng.choices(words, k=300))) for i in range(10_000)], "doc_id bigint, text string").coalesce(1).write.parquet(f"{tmp_path}/d")
    docs = spark.read.parquet(f"{tmp_path}/d")
    took = []
    for limit in (lm.BROADCAST_FILTER, 0):
        began = time.time()
        assert lm.scores(docs, broadcast_limit=limit).where("n_words = 300").count() == 10_000
        took.append(time.time() - began)
    assert took[1] < 3 * took[0] + 5


def test_lm_edges(spark, awkward, nothing):
    got = lm.scores(awkward).collect()
    assert len(got) == awkward.count()
    by = {r["doc_id"]: r for r in got}
    assert all(by[i]["n_words"] == 0 and by[i]["perplexity"] is None for i in (1, 2, 5))
    assert by[3]["n_words"] == 360000 and by[None]["n_words"] == 7
    assert lm.scores(nothing).collect() == []


