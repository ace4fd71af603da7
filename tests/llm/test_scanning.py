"""Language spans, toxicity, secrets, BPE and the byte scanner, against plain versions."""

import base64
import math
import random
import re

import numpy as np
import pyarrow as pa
import pytest
from pyspark.sql import functions as F

from rankfuse.llm import bpe, langid, secrets, toxicity
from rankfuse.llm import bytescan as B


def test_byte_scanner_against_python():
    texts = ["one two", None, "", "a\nb\n\nc", "\n", "é x", "no end"]
    column = pa.array(texts)
    words, pieces = [], []
    for k in B.blocks(column, 8):
        s, e, row = B.words(k)
        words += [(k.first + r, k.data[a:b].tobytes().decode()) for a, b, r in zip(s, e, row, strict=True)]
        s, e, row, no = B.splits(k, 10)
        pieces += [(k.first + r, n, k.data[a:b].tobytes().decode()) for a, b, r, n in zip(s, e, row, no, strict=True)]
    assert words == [(i, w) for i, t in enumerate(texts) for w in re.findall(r"\w+", t or "")]
    assert pieces == [(i, n, p) for i, t in enumerate(texts) if t is not None for n, p in enumerate(t.split("\n"))]
    sliced = column.slice(3, 3)
    assert sum(k.n for k in B.blocks(sliced)) == 3 and next(B.blocks(sliced)).data[:1].tobytes() == b"a"


def test_range_hash_tells_ranges_apart():
    data = np.frombuffer(b"abcabcabd" * 50, np.uint8)
    h = B.RangeHash(data)
    assert h(np.array([0]), np.array([3])) == h(np.array([3]), np.array([6]))
    assert h(np.array([0]), np.array([3])) != h(np.array([6]), np.array([9]))
    assert h(np.array([0]), np.array([3])) != h(np.array([0]), np.array([4]))


# byte-pair encoding -------------------------------------------------------


@pytest.fixture(scope="module")
def reference():
    import tiktoken

    ranks = {base64.b64decode(a): int(b) for a, b in map(bytes.split, open(bpe.DEFAULT_VOCABULARY, "rb"))}
    return tiktoken.Encoding("whole", pat_str=bpe.PATTERN, mergeable_ranks=ranks, special_tokens={})


def test_fragments_give_the_whole_encoding(reference):
    rng = random.Random(5)
    texts = ["".join(rng.choice("ab 'sdltvrem!?\n\t.,é 日😀 　9Z") for _ in range(rng.randint(0, 60))) for _ in range(4000)]
    texts += ["it's !!'s 'll", "   lead", "trail   ", "x  y", "a" * 3000]
    coder = bpe.Coder(open(bpe.DEFAULT_VOCABULARY, "rb").read())
    for k in B.blocks(pa.array(texts)):
        ids, at = coder.encode_block(k)
        for i in range(k.n):
            assert ids[at[i] : at[i + 1]].tolist() == reference.encode_ordinary(texts[k.first + i])


def test_bpe_of_documents(spark, sf_dir, reference):
    docs = spark.read.parquet(f"{sf_dir}/documents.parquet")
    for r in bpe.encode(docs).join(docs, "doc_id").collect():
        assert r["token_ids"] == reference.encode_ordinary(r["text"]) and r["n_tokens"] == len(r["token_ids"]) and r["round_trip"]


def test_bpe_edges(spark, awkward, nothing):
    tokens = bpe.encode(awkward)
    assert tokens.count() == awkward.count()
    back = {(r["doc_id"], r["text"]) for r in bpe.decode(tokens).collect()}
    assert back == {(r["doc_id"], r["text"]) for r in awkward.collect()}
    by = {r["doc_id"]: r for r in tokens.collect()}
    assert by[1]["token_ids"] is None and by[1]["round_trip"] is None and by[2]["token_ids"] == [] and by[2]["n_tokens"] == 0
    assert bpe.encode(nothing).collect() == []
    bad = spark.createDataFrame([(1, [60000])], "doc_id bigint, token_ids array<int>")
    with pytest.raises(Exception, match="not in the vocabulary"):
        bpe.decode(bad).collect()
    cut = bpe.Coder(open(bpe.DEFAULT_VOCABULARY, "rb").read()).encode_block(next(B.blocks(pa.array(["😀"]))))[0].tolist()
    part = spark.createDataFrame([(1, cut[:1])], "doc_id bigint, token_ids array<int>")
    assert len(cut) > 1 and "\ufffd" in bpe.decode(part).first()["text"]  # cut inside a character


def test_two_vocabularies_in_one_worker(spark, tmp_path):
    small = tmp_path / "bytes.tiktoken"
    small.write_bytes(b"\n".join(base64.b64encode(bytes([i])) + b" " + str(i).encode() for i in range(256)))
    docs = spark.createDataFrame([(1, "the cat")], "doc_id bigint, text string").coalesce(1)
    for _ in range(2):
        assert bpe.encode(docs, vocabulary=str(small)).first()["token_ids"] == list(b"the cat")
        assert bpe.encode(docs).first()["n_tokens"] < 7

# language ------------------------------------------------------------------


def _viterbi_plain(scores, penalty):
    n, width = scores.shape
    best = scores[0].copy()
    back = []
    for t in range(1, n):
        step = [max(range(width), key=lambda a, b=b: (best[a] - (penalty if a != b else 0), a == b, -a)) for b in range(width)]
        best = np.array([best[a] - (penalty if a != b else 0) + scores[t][b] for b, a in enumerate(step)])
        back.append(step)
    label = [int(best.argmax())]
    for step in reversed(back):
        label.append(step[label[-1]])
    return label[::-1]


def test_viterbi_side_by_side_equals_plain():
    rng = np.random.default_rng(3)
    counts = np.array([5, 0, 17, 1, 9])
    scores = rng.normal(0, 3, (counts.sum(), 3)).astype(np.float32)
    got = langid.viterbi(scores, counts, 2.5)
    at = 0
    for c in counts:
        if c:
            total = lambda lab, s=scores[at : at + c]: sum(float(s[i, x]) for i, x in enumerate(lab)) - 2.5 * sum(a != b for a, b in zip(lab, lab[1:], strict=False))
            assert total(got[at : at + c].tolist()) == pytest.approx(total(_viterbi_plain(scores[at : at + c], 2.5)), abs=1e-3)
        at += c


def test_viterbi_in_parts_equals_one_pass():
    rng = np.random.default_rng(4)
    for _ in range(20):
        counts = rng.integers(0, 40, 6)
        scores = rng.normal(0, 3, (counts.sum(), 4)).astype(np.float32)
        assert (langid.viterbi(scores, counts, 2.5, part=5) == langid.viterbi(scores, counts, 2.5)).all()


def test_word_scores_against_plain():
    rng = random.Random(6)
    texts = [" ".join("".join(rng.choice(letters) for _ in range(rng.randint(1, 7))) for _ in range(60)) for letters in ("abcde", "cdefé", "где жз") for _ in range(8)]
    langs = [x for x in ("aa", "bb", "cc") for _ in range(8)]
    model = langid.fit(pa.array(texts), langs)
    k = next(B.blocks(pa.array(["abé де x", "ced жз2ab"]), 1 << 30))
    s, e, row, scores = langid.word_scores(model, k)

    def bucket(a, b, c):
        return ((a | b << 8 | c << 16) * 0x9E3779B1 & 0xFFFFFFFF) >> 16

    for i, (a, b, r) in enumerate(zip(s, e, row, strict=True)):
        word = k.data[a:b].tobytes()
        text = k.data[k.starts[r] : k.ends[r]].tobytes().lower()
        inside = lambda p, t=text: t[p] if 0 <= p < len(t) and B.LETTER[t[p]] else 32
        latin = word[0] < 0xD0
        for j, lang in enumerate(model.languages[: model.trained]):
            want = sum(float(model.table[bucket(inside(p - 1), inside(p), inside(p + 1)), j]) for p in range(a - k.starts[r], b - k.starts[r]))
            want += 0 if latin == (lang != "cc") else langid.IMPOSSIBLE
            assert scores[i, j] == pytest.approx(want, abs=1e-3)
    assert len(s) == 6


def test_training_sample_is_bounded(spark):
    rows = [(None, "same words here", "en")] * 50 + [(i, "andere Worte da", "de") for i in range(30)]
    model = langid.train(spark.createDataFrame(rows, "doc_id bigint, text string, lang string"), per_language=5)
    assert model.languages[:2] == ["de", "en"]
    few = langid.fit(pa.array(["same words here"] * 5 + ["andere Worte da"] * 5), ["en"] * 5 + ["de"] * 5)
    assert np.allclose(model.table, few.table)


def test_languages_of_held_out_documents(spark):
    docs = spark.read.parquet("/root/testdata/sf0.01/documents.parquet")
    model = langid.train(docs.where("doc_id % 2 = 0"))
    spans = langid.spans(docs.where("doc_id % 2 = 1"), model)
    main = spans.groupBy("doc_id", "lang").agg(F.sum("n_words").alias("n")).groupBy("doc_id").agg(F.max_by("lang", "n").alias("found"))
    rows = main.join(docs.select("doc_id", "lang"), "doc_id").collect()
    assert sum(r["found"] == r["lang"] for r in rows) >= 0.97 * len(rows)


def test_mixed_languages_and_scripts(spark):
    docs = spark.read.parquet("/root/testdata/sf0.01/documents.parquet")
    model = langid.train(docs)
    some = {r["lang"]: r["t"] for r in docs.where("length(text) > 800").groupBy("lang").agg(F.min(F.substring("text", 1, 600)).alias("t")).collect()}
    mixed = spark.createDataFrame([(1, some["en"] + "\n" + some["de"] + "\n" + some["en"]), (2, "Привет, мир. 日本語のテキスト 한국어 문장")], "doc_id bigint, text string")
    rows = langid.spans(mixed, model).orderBy("doc_id", "span_no").collect()
    labels = [r["lang"] for r in rows if r["doc_id"] == 1]
    assert labels == ["en", "de", "en"]
    assert [r["lang"] for r in rows if r["doc_id"] == 2] == ["ru", "ja", "ko"]
    second = [r for r in rows if r["doc_id"] == 1][1]
    assert abs(second["start"] - (len(some["en"]) + 1)) < 60


def test_language_edges(spark, awkward, nothing):
    docs = spark.read.parquet("/root/testdata/sf0.01/documents.parquet")
    model = langid.train(docs)
    rows = langid.spans(awkward, model).collect()
    assert {r["doc_id"] for r in rows} == {1, 2, 3, 4, 5, 6, None}
    for i in (1, 2, 5):
        assert [(r["start"], r["end"], r["lang"], r["n_words"]) for r in rows if r["doc_id"] == i] == [(0, 0, "und", 0)]
    assert len([r for r in rows if r["doc_id"] == 4]) == 2 * len([r for r in rows if r["doc_id"] == 4 and r["span_no"] == 0]) / 2
    assert langid.spans(nothing, model).collect() == []
    untrained = langid.train(nothing)
    assert {r["lang"] for r in langid.spans(awkward.where("doc_id = 4"), untrained).collect()} == {"und"}


# toxicity ------------------------------------------------------------------


def _bags(n, seed):
    rng = random.Random(seed)
    words = [f"w{i}" for i in range(300)]
    texts, y = [], []
    for _ in range(n):
        sent = [" ".join(rng.choice(words) for _ in range(8)) for _ in range(rng.randint(1, 8))]
        bad = rng.random() < 0.3
        if bad:
            sent[rng.randrange(len(sent))] += " " + rng.choice(["vile", "nasty", "awful"])
        texts.append(". ".join(sent) + ".")
        y.append(bad)
    return texts, np.array(y)


def test_noisy_or_learns_from_document_labels():
    texts, y = _bags(600, 1)
    model = toxicity.fit(pa.array(texts), y)
    held, want = _bags(400, 2)
    k = next(B.blocks(pa.array(held)))
    score, s, e, row, p = toxicity.document_scores(model, k)
    assert ((score >= 0.5) == want).mean() > 0.97
    for r in range(k.n):  # noisy-or of the row's own sentences
        assert score[r] == pytest.approx(1 - np.prod(1 - p[row == r]), abs=1e-9)
    hit = [k.data[a:b].tobytes().decode() for a, b, x in zip(s, e, p, strict=True) if x >= 0.5]
    assert sum(any(w in t for w in ("vile", "nasty", "awful")) for t in hit) > 0.97 * len(hit)


def _fit_plain(texts, toxic, epochs=70, rate=0.15, l1=1e-4, min_docs=5):
    """The same training, one sentence and feature at a time."""
    def features(sentence):
        words = re.findall(r"[a-z0-9]+", sentence.lower())
        return words + [w[:n] + "*" + str(n) for w in words for n in toxicity.STEMS if len(w) >= n]

    docs = [[features(s) for s in re.split(r"[\n!.?]", t) if s] for t in texts]
    seen: dict = {}
    for d in docs:
        for f in {f for s in d for f in s}:
            seen[f] = seen.get(f, 0) + 1
    w = {f: 0.0 for f, c in seen.items() if c >= min_docs}
    b, m, v, mb, vb = -5.0, dict.fromkeys(w, 0.0), dict.fromkeys(w, 0.0), 0.0, 0.0
    for step in range(1, epochs + 1):
        g, gb = dict.fromkeys(w, 0.0), 0.0
        for d, y in zip(docs, toxic, strict=True):
            p = [1 / (1 + math.exp(-(b + sum(w.get(f, 0.0) for f in s)))) for s in d]
            q = math.prod(1 - x for x in p)
            for s, x in zip(d, p, strict=True):
                part = x * (-q / max(1 - q, 1e-9) if y else 1.0) / len(docs)
                gb += part
                for f in s:
                    if f in g:
                        g[f] += part
        a, c = 1 - 0.9**step, 1 - 0.99**step
        for f in w:
            m[f], v[f] = 0.9 * m[f] + 0.1 * g[f], 0.99 * v[f] + 0.01 * g[f] ** 2
            pace = rate / (math.sqrt(v[f] / c) + 1e-6)
            x = w[f] - pace * m[f] / a
            w[f] = math.copysign(max(abs(x) - pace * l1, 0), x)
        mb, vb = 0.9 * mb + 0.1 * gb, 0.99 * vb + 0.01 * gb**2
        b -= rate * (mb / a) / (math.sqrt(vb / c) + 1e-6)
    weight = lambda s: b + sum(w[f] for f in features(s) if abs(w.get(f, 0)) > 1e-3)
    return lambda s: 1 / (1 + math.exp(-weight(s)))


def test_training_and_query_against_brute_force(spark):
    texts, y = _bags(150, 5)
    plain = _fit_plain(texts, y)
    model = toxicity.fit(pa.array(texts), y)
    held, _ = _bags(60, 6)
    want = set()
    for d, t in enumerate(held):
        parts = [s for s in re.split(r"[\n!.?]", t) if s]
        p = [plain(s) for s in parts]
        score = 1 - math.prod(1 - x for x in p)
        if score >= toxicity.THRESHOLD:
            for i, (s, x) in enumerate(zip(parts, p, strict=True)):
                if x >= toxicity.THRESHOLD or (max(p) < toxicity.THRESHOLD and i == p.index(max(p))):
                    want.add((d, i, s, round(x, 3), round(score, 3)))
    df = spark.createDataFrame(list(enumerate(held)), "doc_id bigint, text string")
    got = {(r["doc_id"], r["sentence_no"], r["sentence"], round(r["sentence_score"], 3), round(r["doc_score"], 3)) for r in toxicity.offending(df, model).collect()}
    assert got == want and len(want) > 10


def test_toxicity_held_out(spark):
    d = "/root/testdata/sf0.1"
    docs, labels = spark.read.parquet(f"{d}/documents.parquet"), spark.read.parquet(f"{d}/labels.parquet")
    model = toxicity.train(docs, labels.where("doc_id % 4 <> 0"))
    found = {r[0] for r in toxicity.offending(docs, model).select("doc_id").distinct().collect()}
    test = labels.where("doc_id % 4 = 0").collect()
    bad = [r["doc_id"] in found for r in test if r["toxic"]]
    good = [r["doc_id"] in found for r in test if not r["toxic"]]
    assert np.mean(bad) >= 0.9 and np.mean(good) <= 0.01


def test_toxicity_edges(spark, awkward, nothing):
    texts, y = _bags(300, 3)
    model = toxicity.fit(pa.array(texts), y)
    assert toxicity.offending(awkward, model).collect() == []
    assert toxicity.reject(awkward, model).count() == awkward.count()
    assert toxicity.reject(awkward, model).schema == awkward.schema
    assert toxicity.offending(nothing, model).collect() == []
    docs = spark.createDataFrame([(None, "so vile. fine words"), (9, "so vile. fine words"), (9, "so vile. fine words"), (10, "nice")], "doc_id bigint, text string")
    assert sorted(str(r["doc_id"]) for r in toxicity.offending(docs, model).collect()) == ["9", "9", "None"]
    assert [r["doc_id"] for r in toxicity.reject(docs, model).collect()] == [10]
    row = toxicity.offending(docs, model).where("doc_id = 9").first()
    assert row["sentence"] == "so vile" and (row["start"], row["end"], row["sentence_no"]) == (0, 7, 0)
    one_sided = toxicity.train(docs, spark.createDataFrame([(9, 1), (None, 0), (10, None)], "doc_id bigint, toxic int"))
    assert toxicity.reject(docs, one_sided).count() == 4


# secrets -------------------------------------------------------------------


def _ratio_plain(model, token):
    code = [0] + [secrets._CHARS.index(c) + 1 for c in token] + [0]
    return max(sum(t[a][b] for a, b in zip(code[:-1], code[1:], strict=True)) / len(token) for t in model.tables)


def test_secret_ratios_and_held_out_samples(spark, sf_dir):
    docs = spark.read.parquet(f"{sf_dir}/documents.parquet")
    model = secrets.train(docs)
    words = [w for r in docs.limit(50).collect() for w in r["text"].split() if w.isalpha()]
    good = [t for t in secrets.ordinary_identifiers(words, 4000, seed=91) if len(t) >= 16]
    bad = [t for t, _ in secrets.random_strings(500, seed=92)]

    def of(tokens):
        k = next(B.blocks(pa.array(tokens), 1 << 30))
        return secrets.ratios(model, k.data, k.starts, k.ends)[0]

    assert (of(bad) >= secrets.THRESHOLD).mean() > 0.99 and (of(good) >= secrets.THRESHOLD).mean() < 0.005
    for t in bad[:20] + good[:20]:
        assert of([t])[0] == pytest.approx(_ratio_plain(model, t), abs=1e-6)


def test_scan_of_whole_texts_against_plain(spark):
    docs = spark.read.parquet("/root/testdata/sf0.01/documents.parquet")
    model = secrets.train(docs)
    want = set()
    for r in docs.collect():
        raw = r["text"].encode()
        for m in re.finditer(rb"[0-9A-Za-z+/_-]{16,}", raw):
            token = m.group().decode()
            if not token.isdigit() and _ratio_plain(model, token) >= secrets.THRESHOLD:
                want.add((r["doc_id"], m.start(), m.end(), token[:4] + "***"))
    got = {(r["doc_id"], r["start"], r["end"], r["masked"]) for r in secrets.scan(docs, model).collect()}
    assert got == want and want


def test_secret_scan_and_edges(spark, sf_dir, awkward, nothing):
    model = secrets.train(spark.read.parquet(f"{sf_dir}/documents.parquet"))
    key = "4f9a1c77be02d3e8a65b90cc12ef7a3d"
    docs = spark.createDataFrame([(1, f"é token={key}; card 4111111111111111 end"), (None, key), (2, "an_ordinary_identifier_name"), (2, None)], "doc_id bigint, text string")
    rows = secrets.scan(docs, model).collect()
    assert {(r["doc_id"], r["start"], r["end"]) for r in rows} == {(1, 9, 41), (None, 0, 32)}
    assert all(r["masked"] == "4f9a***" for r in rows)
    assert secrets.scan(awkward, model).collect() == [] and secrets.scan(nothing, model).collect() == []
    assert secrets.scan(docs, secrets.train(nothing)).count() >= 2
