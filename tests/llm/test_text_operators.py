"""The text operators on Spark: awkward rows, and whole results against brute force."""

import hashlib
import zlib

import numpy as np
import pytest
import tiktoken
from pyspark.sql import functions as F
from tokenizers import Tokenizer

_tokenizer_assets = pytest.importorskip("terrajoin._tokenizer_assets")

from terrajoin.llm import bpe, decontam, edit_counts, html_extract, line_quality, passages, pii, quality_rules, simhash, token_files  # noqa: E402
from terrajoin.llm.queries import ORACLES, QUERIES  # noqa: E402

MULTI, WORDS, BYTES = (_tokenizer_assets.path(n) for n in ("byte_bpe_multi_50k.tiktoken", "word_bpe_49k.json", "byte_bpe_50k.tiktoken"))
PATTERN = _tokenizer_assets.PATTERN
PASSAGE = " ".join(f"word{i} of the passage" for i in range(20))
ROWS = [
    (1, None),
    (2, ""),
    (3, "   \n\t "),
    (4, "Short text."),
    (5, PASSAGE + " and a tail of its own"),
    (6, "something else before it " + PASSAGE),
    (7, PASSAGE + " and a tail of its own"),
    (7, PASSAGE + " and a tail of its own"),
    (8, "long " * 60_000),
    (9, "mail a.b@x.org or +1 (415) 555-2671, 10.0.0.1\n" * 3),
    (None, "a row without an id, " + PASSAGE),
]
CLASHES = ("fp", "shard", "key", "a", "b", "at", "words", "tie", "n_words", "spans", "items", "id", "y", "root", "__spans", "ids", "path")


@pytest.fixture(scope="module")
def docs(spark):
    df = spark.createDataFrame(ROWS, "doc_id long, text string")
    for c in CLASHES:
        df = df.withColumn(c, F.lit(f"clash {c}"))
    return df.withColumn("lang", F.lit(None).cast("string")).withColumn("source", F.lit("s")).withColumn("n_chars", F.length("text").cast("long"))


@pytest.fixture(scope="module")
def labels(spark):
    return spark.createDataFrame([(i, i % 2, 0) for i in range(1, 10)] + [(4, None, None), (None, 1, 1), (4, 1, 0)], "doc_id long, quality int, toxic int")


@pytest.fixture(scope="module")
def benchmark(spark):
    return spark.createDataFrame([(10, PASSAGE), (11, "Short TEXT"), (12, None), (None, "tail of"), (13, ""), (14, PASSAGE)], "item_id long, text string")


def empty(df):
    return df.where("false")


def by_row(df, *columns):
    return sorted([tuple(r) for r in df.select("doc_id", *columns).collect()], key=lambda r: (r[0] is None, r[0] or 0, str(r)))


def rows(values):
    return sorted(values, key=lambda r: (r[0] is None, r[0] or 0, str(r)))


def test_quality_rules(docs):
    got = quality_rules.quality_rules(docs)
    want = rows([(i, *quality_rules.measure(t)[:5]) for i, t in ROWS])
    assert by_row(got, *quality_rules.COUNTS) == want
    for r in got.collect():
        assert r["base_failed"] == (r["n_words"] < 50 or 100 * r["n_repeat_words"] > 50 * r["n_words"])
        assert not (r["kept"] and r["base_failed"]) and 0 <= r["p_good"] <= 1
    assert quality_rules.quality_rules(empty(docs)).count() == 0


def test_quality_rules_keep_the_good(spark):
    """Documents marked good that pass the base rule are kept, nearly all marked bad go."""
    d = "/root/testdata/sf0.01"
    got = quality_rules.quality_rules(spark.read.parquet(f"{d}/documents.parquet"))
    j = got.join(spark.read.parquet(f"{d}/labels.parquet"), "doc_id").where("not base_failed").groupBy("quality").agg(F.avg(F.col("kept").cast("double")).alias("kept"))
    kept = {r["quality"]: r["kept"] for r in j.collect()}
    assert kept[1] > 0.99 and kept.get(0, 0) < 0.2


def test_personal_data(docs):
    tagger = pii.train_tagger(docs, rows=5)
    got = by_row(pii.personal_data(docs, tagger), "n_email", "n_ip", "n_card", "n_phone", "base_sha256")
    want = []
    for i, t in ROWS:
        f = pii.base_spans(t or "")
        want.append((i, *(len(f[k]) for k in pii.KINDS[:4]), hashlib.sha256(pii.digest(f).encode()).hexdigest()))
    assert got == rows(want)
    assert pii.personal_data(empty(docs), tagger).count() == 0
    masked = {r[0]: r[1] for r in by_row(pii.mask_documents(docs, tagger), "text")}
    assert masked[1] is None and "[EMAIL]" in masked[9] and "@" not in masked[9]


def test_decontamination(docs, benchmark):
    got = by_row(decontam.contamination(docs, benchmark), "n_words", "n_hit", "n_items", "contaminated")
    byid = {r[0]: r[1:] for r in got}
    assert byid[1] == (0, 0, 0, False) and byid[2] == (0, 0, 0, False)
    assert byid[4] == (2, 2, 1, True) and byid[5] == (86, 80, 2, True)
    blocks = by_row(decontam.contamination(docs, benchmark, block_words=20), "n_words", "n_hit", "n_items", "items_sha256", "contaminated")
    assert blocks == by_row(decontam.contamination(docs, benchmark), "n_words", "n_hit", "n_items", "items_sha256", "contaminated")
    assert decontam.contamination(empty(docs), benchmark).count() == 0
    assert {r[2] for r in by_row(decontam.contamination(docs, empty(benchmark)), "n_words", "n_hit")} == {0}
    assert len(got) == len(ROWS)
    kept = decontam.clean_documents(docs, benchmark)
    assert kept.columns == docs.columns
    assert sorted(r[0] for r in kept.select("doc_id").collect() if r[0]) == [1, 2, 3, 8, 9]


def test_long_benchmark_items_are_cut_without_a_loss(spark, docs, benchmark, monkeypatch):
    want = by_row(decontam.contamination(docs, benchmark), "n_words", "n_hit", "n_items", "items_sha256")
    monkeypatch.setattr(decontam, "PIECE_WORDS", 7)
    pieces = decontam.pieces_of(benchmark).collect()
    windows = {w for r in pieces for w in decontam.patterns_of([(r[0], r[1])])}
    assert windows == set(decontam.patterns_of([("10", PASSAGE), ("11", "Short TEXT")]))
    assert by_row(decontam.contamination(docs, benchmark), "n_words", "n_hit", "n_items", "items_sha256") == want


def test_quality_rules_verdict_against_plain_expectation_maximisation(spark):
    """Posterior and verdict of the query against the same model written over documents instead of patterns."""
    import math

    texts_ = [r[0] for r in spark.read.parquet("/root/testdata/sf0.001/documents.parquet").select("text").collect()]
    votes = [quality_rules.measure(t) for t in texts_]
    passing = [v[5:] for v in votes if v[0] >= 50 and 100 * v[4] <= 50 * v[0]]
    prior, rates, n = 0.85, [quality_rules.START] * len(quality_rules.RULES), len(passing)
    odds = lambda v: math.log(prior / (1 - prior)) + sum(math.log(rates[j][0][x + 1] / rates[j][1][x + 1]) for j, x in enumerate(v))
    for _ in range(60):
        p = [1 / (1 + math.exp(-odds(v))) for v in passing]
        weight = quality_rules.WEIGHT * n
        new = []
        for j in range(len(rates)):
            sums = [[quality_rules.START[k][x] * weight + sum((q if k == 0 else 1 - q) for q, v in zip(p, passing, strict=True) if v[j] + 1 == x) for x in range(3)] for k in range(2)]
            new.append(tuple(tuple(c / sum(s) for c in s) for s in sums))
        prior, rates = min(max((weight * 0.85 + sum(p)) / (n + weight), 0.02), 0.98), new
    some = spark.createDataFrame(list(enumerate(texts_)), "doc_id long, text string")
    got = {r["doc_id"]: r for r in quality_rules.quality_rules(some).collect()}
    for i, v in enumerate(votes):
        want = 1 / (1 + math.exp(-odds(v[5:])))
        assert abs(got[i]["p_good"] - want) < 1e-6
        if abs(want - 0.5) > 1e-6:
            assert got[i]["kept"] == (not got[i]["base_failed"] and want >= 0.5)


def test_html(spark):
    pages = spark.createDataFrame([(1, "u", None), (2, None, ""), (3, "u", "<article><p>Some text, of a page.</p></article>"), (3, "u", "<article><p>Some text, of a page.</p></article>"), (4, "u", "<p>" + "word " * 50_000)], "page_id long, url string, html string").withColumn("text", F.lit("clash"))
    got = sorted(tuple(r) for r in html_extract.extract(pages).fillna("").collect())
    assert [(r[0], r[3]) for r in got] == [(1, 0), (2, 0), (3, 21), (3, 21), (4, 5 * 50_000 - 1)]
    assert html_extract.extract(empty(pages)).count() == 0


def test_token_files(docs, spark):
    library = Tokenizer.from_file(WORDS)
    ordered = sorted(ROWS, key=lambda r: (r[0] is not None, r[0] or 0))
    start, want = 0, []
    for i, t in ordered:
        ids = [*library.encode(t or "", add_special_tokens=False).ids, 1]
        want.append((i, start, len(ids), zlib.crc32(np.array(ids, "<u4").tobytes())))
        start += len(ids)
    assert by_row(token_files.token_round_trip(docs, WORDS), "start", "n_tokens", "ids_crc32") == rows(want)
    assert token_files.token_round_trip(empty(docs), WORDS).count() == 0


def test_bpe(docs):
    ranks = bpe.read_ranks(MULTI)
    library = tiktoken.Encoding("own", pat_str=PATTERN, mergeable_ranks=ranks, special_tokens={})
    want = []
    for i, t in ROWS:
        ids = library.encode_ordinary(t or "")
        want.append((i, len(ids), hashlib.sha256(np.array(ids, "<u4").tobytes()).hexdigest(), hashlib.sha256((t or "").encode()).hexdigest()))
    assert by_row(bpe.encode_documents(docs, MULTI, PATTERN), "n_tokens", "ids_sha256", "decoded_sha256") == rows(want)
    assert bpe.encode_documents(empty(docs), MULTI, PATTERN).count() == 0


def test_passages(docs):
    got = {r["doc_id"]: r for r in passages.repeated_passages(docs).collect()}
    assert set(got) == {5, 6, 7} and got[5]["n_repeated_words"] >= 80
    assert {r["class_id"] for r in got.values()} == {5} and all(r["n_links"] > 0 for r in got.values())
    assert {tuple(r) for r in passages.passage_links(docs).collect()} <= {(5, 6), (5, 7), (6, 7)}
    assert passages.repeated_passages(empty(docs)).count() == 0


def test_passages_planted(spark, sf):
    """Planted passages are found in every document that has one; documents without any stay out."""
    d = spark.read.parquet(f"{sf}/documents.parquet")
    texts = {r[0]: r[1] for r in d.collect()}
    got = {r["doc_id"] for r in passages.repeated_passages(d).collect()}
    seen: dict = {}
    for i, t in texts.items():
        w = decontam.words_of(t)
        for k in range(len(w) - 49):
            seen.setdefault(hash(tuple(w[k : k + 50])), set()).add(i)
    exact = {i for ids in seen.values() if len(ids) > 1 for i in ids}
    assert exact - got == set() and len(exact) > 10


def brute_components(pairs):
    prints = sorted({f for _, f in pairs})
    parent = {f: f for f in prints}

    def find(x):
        while parent[x] != x:
            x = parent[x]
        return x

    for i, a in enumerate(prints):
        for b in prints[:i]:
            if (a ^ b).bit_count() <= 4:
                parent[find(a)] = find(b)
    least: dict = {}
    for d, f in pairs:
        if d is not None:
            least[find(f)] = min(d, least.get(find(f), d))
    return {f: least.get(find(f)) for f in prints}


@pytest.mark.parametrize("shard_rows", [3, 4000])
def test_simhash(docs, shard_rows):
    pairs = [(i, simhash.fingerprint(t)) for i, t in ROWS]
    least = brute_components(pairs)
    got = by_row(simhash.simhash_components(docs, shard_rows=shard_rows), "fingerprint", "component_id")
    assert got == rows([(i, f"{f:016x}", least[f]) for i, f in pairs])
    assert simhash.simhash_components(empty(docs)).count() == 0


def test_components_of_a_long_path(spark):
    edges = spark.createDataFrame([(i, i + 1) for i in range(200)] + [(300 + i, 300) for i in range(1, 50)], "a long, b long")
    got = {r[0]: r[1] for r in simhash.components(edges).collect()}
    assert {got.get(i, i) for i in range(201)} == {0} and {got.get(i, i) for i in range(300, 350)} == {300}


def spark_rows(like, rows_):
    return like.sparkSession.createDataFrame(rows_, "doc_id long, text string").withColumn("id", F.lit(1)).withColumn("root", F.lit("x")).withColumn("n", F.lit(2)).withColumn("words", F.lit("w")).withColumn("rows", F.lit(0))


def test_one_of_each(docs):
    kept = simhash.one_of_each(docs.select("doc_id", "text", "lang", "source", "n_chars"))
    assert kept.columns == ["doc_id", "text", "lang", "source", "n_chars"]
    ids = [r[0] for r in kept.select("doc_id").collect()]
    pairs = [(i, simhash.fingerprint(t)) for i, t in ROWS if i is not None]
    least = brute_components(pairs)
    assert sorted(i for i in ids if i) == sorted({i for i, f in pairs if least[f] == i}) and ids.count(None) == 1
    some = spark_rows(docs, [(5, PASSAGE), (7, PASSAGE), (7, "quite another text that nobody else has in this table"), (9, None), (9, ""), (9, PASSAGE + " x y z"), (None, PASSAGE)])
    assert {(r[0], r[1]) for r in simhash.one_of_each(some).select("doc_id", "text").collect()} >= {(5, PASSAGE), (7, "quite another text that nobody else has in this table"), (None, PASSAGE)}
    assert (7, PASSAGE) not in {(r[0], r[1]) for r in simhash.one_of_each(some).select("doc_id", "text").collect()}
    assert simhash.one_of_each(some).where("doc_id = 9 and coalesce(text, '') = ''").count() == 1
    same = docs.select("doc_id", "text").where("doc_id = 7").unionByName(docs.select("doc_id", "text").where("doc_id = 4"))
    assert sorted(r[0] for r in simhash.one_of_each(same).select("doc_id").collect()) == [4, 7]


def test_line_quality(docs, labels):
    got = by_row(line_quality.line_quality(docs, labels), "held_out", "score", "predicted")
    assert len(got) == len(ROWS) and all(0 <= r[2] <= 1 and r[3] == (r[2] >= 0.5) for r in got)
    assert all(r[1] == (r[0] is not None and zlib.crc32(str(r[0]).encode()) % 3 == 1) for r in got)
    assert {r[2] for r in line_quality.line_quality(docs, empty(labels)).select("doc_id", "held_out", "score").collect()} == {0.5}
    assert line_quality.line_quality(empty(docs), labels).count() == 0


def test_line_quality_held_out(spark):
    d = "/root/testdata/sf0.01"
    docs, labels = spark.read.parquet(f"{d}/documents.parquet"), spark.read.parquet(f"{d}/labels.parquet")
    got = line_quality.line_quality(docs, labels).where("held_out").join(labels, "doc_id").select("predicted", "quality").collect()
    assert len(got) > 50 and np.mean([p == q for p, q in got]) > 0.95


def test_edit_counts(docs):
    library = tiktoken.Encoding("own", pat_str=PATTERN, mergeable_ranks=bpe.read_ranks(BYTES), special_tokens={})
    want = []
    for i, t in ROWS:
        edits = edit_counts.cleanup_edits(t or "")
        want.append((i, len(library.encode_ordinary(t or "")), len(edits), len(library.encode_ordinary(edit_counts.apply_edits(t or "", edits)))))
    assert by_row(edit_counts.edit_counts(docs, BYTES, PATTERN), "n_tokens_before", "n_edits", "n_tokens") == rows(want)
    assert edit_counts.edit_counts(empty(docs), BYTES, PATTERN).count() == 0


def test_queries_are_registered():
    assert {f"op{n}" for n in range(1, 11)} == {q.split("_")[0] for q in QUERIES if q.startswith("op")} and "pipeline" in QUERIES
    assert set(ORACLES) <= set(QUERIES)


def test_pipeline_against_its_parts(spark, sf):
    import corpus_pipeline

    docs = spark.read.parquet(f"{sf}/documents.parquet")
    labels, bench = (spark.read.parquet(f"{sf}/{n}.parquet") for n in ("labels", "benchmark"))
    scores = {r[0]: r[1] for r in line_quality.line_quality(docs, labels).select("doc_id", "score").collect()}
    left = [(r[0], r[1]) for r in docs.select("doc_id", "text").collect() if scores[r[0]] >= 0.5]
    pairs = [(i, simhash.fingerprint(t)) for i, t in left]
    least = brute_components(pairs)
    left = [(i, t) for (i, t), (_, f) in zip(left, pairs, strict=True) if least[f] == i]
    hit = {r[0] for r in decontam.contamination(docs, bench).where("contaminated").select("doc_id").collect()}
    left = {i for i, _ in left if i not in hit}
    got = {r[0]: r for r in corpus_pipeline.run(spark, sf).collect()}
    assert set(got) == left
    texts = {r[0]: r[1] for r in docs.select("doc_id", "text").collect()}
    plain = [i for i in left if not pii.SIGNS.search(texts[i] or "")]
    assert len(plain) > 20
    for i in plain:
        assert got[i]["decoded_sha256"] == hashlib.sha256((texts[i] or "").encode()).hexdigest()


def test_pipeline_stages_with_awkward_rows(spark, docs, labels, benchmark, tmp_path):
    """Nulls, empty tables, repeated ids and clashing columns pass through every stage; columns stay as they are."""
    import corpus_pipeline

    for name, df in (("documents", docs), ("labels", labels), ("benchmark", benchmark)):
        df.write.parquet(f"{tmp_path}/{name}.parquet")
        empty(df).write.parquet(f"{tmp_path}/none/{name}.parquet")
    for folder, some in ((str(tmp_path), docs), (f"{tmp_path}/none", docs.select("doc_id", "text").where("doc_id is null or doc_id < 3"))):
        left = some
        for _, stage in corpus_pipeline.STAGES[:-1]:
            left = stage(spark, left, folder)
            assert left.columns == some.columns
            left = spark.createDataFrame(left.collect(), left.schema)
        out = corpus_pipeline.STAGES[-1][1](spark, left, folder).collect()
        assert len(out) == left.count()
    assert left.where("doc_id is null").count() == 1


def recombined(seed=5, half=60):
    """Texts with two frequent lines of 20 words; the 12 words between them are those of one other text, far apart."""
    rng = np.random.default_rng(seed)
    fresh = lambda n: " ".join(f"x{v}" for v in rng.integers(0, 1 << 40, n))
    one, two, rare = fresh(20), fresh(20), [fresh(12) for _ in range(half)]
    return [(i, f"{fresh(30)} {one} {rare[i % half]} {two} {fresh(30)}") for i in range(2 * half)]


def links_of(spark, rows_):
    return sorted(tuple(r) for r in passages.passage_links(spark.createDataFrame(rows_, "doc_id long, text string")).collect())


@pytest.mark.parametrize(("group", "block"), [(48, 16_384), (1000, 16_384), (48, 50)])
def test_rare_passages_behind_a_frequent_line(spark, monkeypatch, group, block):
    """In groups that are compared as they are, masked in one task, and masked by all tasks."""
    monkeypatch.setattr(passages, "GROUP", group)
    monkeypatch.setattr(passages, "BLOCK", block)
    assert links_of(spark, recombined()) == [(i, i + 60) for i in range(60)]


def around_a_line(pairs=40, others=300, seed=12):
    """Pairs that share a passage of 60 words in which stands a line of 25 words that many others hold."""
    rng = np.random.default_rng(seed)
    fresh = lambda n: " ".join(f"x{v}" for v in rng.integers(0, 1 << 40, n))
    line = fresh(25)
    rows_ = [(1000 + i, f"{fresh(40)} {line} {fresh(40)}") for i in range(others)]
    for k in range(pairs):
        left = int(rng.integers(0, 36))
        passage = f"{fresh(left)} {line} {fresh(35 - left)}"
        rows_ += [(2 * k, f"{fresh(40)} {passage} {fresh(40)}"), (2 * k + 1, f"{fresh(40)} {passage} {fresh(40)}")]
    return rows_


@pytest.mark.parametrize("block", [16_384, 60])
def test_equal_passages_that_hold_a_frequent_line(spark, monkeypatch, block):
    monkeypatch.setattr(passages, "BLOCK", block)
    assert links_of(spark, around_a_line()) == [(2 * k, 2 * k + 1) for k in range(40)]


@pytest.mark.parametrize("block", [16_384, 50])
def test_one_passage_in_many_surroundings(spark, monkeypatch, block):
    monkeypatch.setattr(passages, "BLOCK", block)
    rng = np.random.default_rng(13)
    fresh = lambda n: " ".join(f"x{v}" for v in rng.integers(0, 1 << 40, n))
    shared = fresh(55)
    some = spark.createDataFrame([(i, f"{fresh(50)} {shared} {fresh(50)}") for i in range(200)], "doc_id long, text string")
    got = passages.passage_classes(some).collect()
    assert {r["class_id"] for r in got} == {0} and all(r["spans"] == "50:105" for r in got)


def near_pairs(seed=11, count=150):
    """Pairs of texts that share a passage of 50 to 110 words in different surroundings, at similarity 0.8 to 0.87."""
    rng = np.random.default_rng(seed)
    fresh = lambda n: [f"x{v}" for v in rng.integers(0, 1 << 40, n)]
    out: list = []
    while len(out) < 2 * count:
        words = fresh(int(rng.integers(50, 111)))
        other, at = list(words), int(rng.integers(10, len(words) - 10))
        other[at : at + int(rng.integers(0, 2))] = fresh(int(rng.integers(0, 15)))
        x, y = ({tuple(w[i : i + 5]) for i in range(len(w) - 4)} for w in (words, other))
        if len(other) >= 50 and 0.8 <= len(x & y) / len(x | y) <= 0.87:
            out += [(len(out) + k, " ".join(fresh(60) + w + fresh(60))) for k, w in enumerate((words, other))]
    return out


def test_near_passages_are_all_found(spark):
    rows_ = near_pairs()
    assert links_of(spark, rows_) == [(i, i ^ 1) for i, _ in rows_ if i % 2 == 0]


def test_passage_classes(spark, docs):
    """One row for each document; documents of one passage have one class, whichever of them were compared."""
    rng = np.random.default_rng(2)
    fresh = lambda n: " ".join(f"x{v}" for v in rng.integers(0, 1 << 40, n))
    shared = fresh(60)
    some = spark.createDataFrame([(i, f"{fresh(50)} {shared if i % 3 else fresh(60)} {fresh(50)}") for i in range(90)], "doc_id long, text string")
    got = {r["doc_id"]: r for r in passages.passage_classes(some).collect()}
    assert {i: r["class_id"] for i, r in got.items()} == {i: 1 if i % 3 else i for i in range(90)}
    assert all((r["n_links"] > 0) == bool(i % 3) for i, r in got.items())
    assert {r["doc_id"]: r["class_id"] for r in passages.passage_classes(docs).collect()} == {i: min(i, 5) if i in (5, 6, 7) else i for i in range(1, 10)}
    assert passages.passage_classes(empty(docs)).count() == 0
