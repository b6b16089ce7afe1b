"""Kernels of the text operators against plain versions of the same definitions."""

import hashlib
import random
import re

import numpy as np
import pytest
import tiktoken
import xxhash
from hypothesis import given, settings
from hypothesis import strategies as st
from tokenizers import Tokenizer

_tokenizer_assets = pytest.importorskip("terrajoin._tokenizer_assets")

from terrajoin.llm import bpe, decontam, edit_counts, html_extract, line_quality, passages, pii, quality_rules, simhash, token_files  # noqa: E402
from terrajoin.llm.chunks import hash_words, word_places  # noqa: E402

RANKS = _tokenizer_assets.path("byte_bpe_multi_50k.tiktoken")
WORDS = _tokenizer_assets.path("word_bpe_49k.json")
ALPHABET = "abcdefghi etnasor ABC 123 éèüßΣς 日本 👍\n\t''sllt  ...!!\r\x1c\xa0 "
texts = st.text(alphabet=ALPHABET, max_size=80)


@pytest.fixture(scope="module")
def codec():
    return bpe.Codec(RANKS, _tokenizer_assets.PATTERN)


def test_transducer_equals_library(codec):
    library = tiktoken.Encoding("own", pat_str=_tokenizer_assets.PATTERN, mergeable_ranks=codec.ranks, special_tokens={})
    rng = random.Random(4)
    docs = ["".join(rng.choice(ALPHABET) for _ in range(rng.randint(0, 60))) for _ in range(3000)] + ["", " ", "\n\n", "x" * 300, "a b " * 50, "  lead", "trail  "]
    for text, ids in zip(docs, codec.encode_all(docs), strict=True):
        assert memoryview(ids).cast("I").tolist() == library.encode_ordinary(text), repr(text)
        assert codec.decode(ids) == text.encode()
        assert codec.encode(text) == ids
    tokens = list(codec.ranks)
    for _ in range(3000):
        piece = b"".join(rng.choice(tokens) for _ in range(rng.randint(1, 4)))
        assert [codec.ranks[t] for t in codec.fst.tokens(piece)] == library._core_bpe.encode_single_piece(piece)


def test_transducer_without_room_for_states(codec):
    small = bpe.Transducer(codec.ranks, max_states=3)
    for word in (b" internationalization", b"thererethnder", b"aaaaaaaaaaaaaaaaa"):
        assert small.tokens(word) == codec.fst.tokens(word)
    assert len(small.states) <= 4


def test_streaming_decode(codec):
    text = "naïve 日本語 👍🏽 end"
    ids = memoryview(codec.encode(text)).cast("I").tolist()
    assert "".join(codec.decode_stream([[i] for i in ids])) == text
    assert "".join(codec.decode_stream([])) == ""


@settings(max_examples=300, deadline=None)
@given(st.binary(max_size=40), st.integers(1, 5))
def test_automaton_equals_the_incremental_decoder(raw, size):
    """Any bytes in any chunks, valid or not."""
    table = {i: bytes((i,)) for i in range(256)}
    decoder = bpe.StreamDecoder(table, bpe.whole_tokens(table))
    got = b"".join([decoder.feed(np.frombuffer(raw[k : k + size], np.uint8)) for k in range(0, len(raw), size)] + [decoder.finish()])
    assert got.decode() == raw.decode("utf-8", "replace")


def test_decoder_keeps_its_state_between_chunks():
    table = {0: b"a\xe2", 1: b"\x82", 2: b"\xacb", 3: "é".encode()}
    decoder = bpe.StreamDecoder(table, bpe.whole_tokens(table))
    assert bpe.whole_tokens(table).tolist() == [False, False, False, True]
    assert [decoder.feed(np.array([i])) for i in (0, 1, 2, 3, 0)] == [b"a", b"", "€b".encode(), "é".encode(), b"a"]
    assert decoder.finish() == "\ufffd".encode()


def test_words_that_share_a_hash_are_told_apart(monkeypatch):
    from terrajoin.llm import chunks

    monkeypatch.setattr(chunks, "hash_words", lambda raw, starts, sizes: sizes.astype(np.uint64) % np.uint64(2))
    table = chunks.WordTable(np.dtype("<u4"), 1000)
    learn = lambda words: [np.frombuffer(w, np.uint8).astype("<u4").tobytes() for w in words]
    for text in (b"ab cd ab efgh x y x", b"cd zz ab " + b"q" * 60 + b" y"):
        line = b" " + text + b" " * 60
        raw = np.frombuffer(line, np.uint8)
        a, b = word_places(raw)
        ids, counts = chunks.gather(table, line, raw, a, b, learn)
        assert bytes(ids.astype(np.uint8)) == text.replace(b" ", b"") and counts.tolist() == [len(w) for w in text.split()]


def test_word_encoder_equals_library():
    library, ours = Tokenizer.from_file(WORDS), token_files.WordEncoder(WORDS, 1)
    rng = random.Random(5)
    docs = ["".join(rng.choice(ALPHABET) for _ in range(rng.randint(0, 60))) for _ in range(2000)] + ["", "  ", "I'LL can't", "<|endoftext|> a", "İstanbul ΑΣ", "w" * 200]
    for text, ids in zip(docs, ours.encode_all(docs), strict=True):
        assert ids.tolist() == [*library.encode(text, add_special_tokens=False).ids, 1], repr(text)


def test_shard_files(tmp_path):
    path = f"{tmp_path}/a/x.zst"
    out = token_files.ShardWriter(path, 2)
    docs = [(None, [5]), (3, []), (3, [1, 2]), (9, list(range(5000)))]
    for doc_id, ids in docs:
        out.add(doc_id, np.array(ids, "<u2").tobytes())
    out.close()
    reader = token_files.ShardReader(path)
    assert [(d, t.tolist()) for d, t in reader.scan(block=64)] == docs
    assert [t.tolist() for t in reader.find(3)] == [[], [1, 2]] and reader.find(4) == []
    assert reader.tokens(3).tolist() == list(range(5000))
    import zstandard

    assert zstandard.ZstdDecompressor().stream_reader(open(path, "rb"), read_across_frames=True).read() == b"".join(np.array(i, "<u2").tobytes() for _, i in docs)
    raw = bytearray(open(path, "rb").read())
    raw[20] ^= 1
    open(path, "wb").write(raw)
    with pytest.raises(Exception):  # noqa: B017
        list(token_files.ShardReader(path).scan())


def test_chunk_hashes_tell_words_apart():
    words = [b"a", b"b", b"ab", b"a" * 8, b"a" * 9, b"a" * 16, b"a" * 17, b"a" * 47, b"a" * 48, "é".encode()]
    raw = np.frombuffer(b" " + b" ".join(words) + b" " * 60, np.uint8)
    a, b = word_places(raw)
    assert [bytes(raw[i:j]) for i, j in zip(a, b, strict=True)] == words
    h = hash_words(raw, a, b - a)
    assert len(set(h.tolist())) == len(words)
    twice = np.frombuffer(b" x " + b" ".join(words) + b" " * 60, np.uint8)
    a, b = word_places(twice)
    assert hash_words(twice, a, b - a)[1:].tolist() == h.tolist()


def brute_pii(t):
    digits = lambda s: re.sub("[^0-9]", "", s)
    return {
        "email": [m.span() for m in re.finditer(r"[A-Za-z0-9._%+-]+@[A-Za-z0-9-]+(\.[A-Za-z0-9-]+)+", t)],
        "ip": [m.span() for m in re.finditer(r"[0-9]+(\.[0-9]+)(\.[0-9]+)(\.[0-9]+)", t) if all(int(p) <= 255 for p in m[0].split("."))],
        "card": [m.span() for m in re.finditer(r"[0-9]([\x20-]?[0-9])+", t) if 16 <= len(digits(m[0])) <= 19 and pii.luhn(digits(m[0]))],
        "phone": [m.span() for m in re.finditer(r"\+[0-9][\x20().0-9-]+[0-9]", t) if 8 <= len(digits(m[0])) <= 15],
    }


@settings(max_examples=300, deadline=None)
@given(st.text(alphabet="ab.@-+1 29.4()%_é", max_size=60))
def test_base_spans(t):
    assert pii.base_spans(t) == brute_pii(t)


def test_base_spans_of_very_long_numbers():
    assert pii.base_spans("x " + "0" * 5000 + ".1.2.3")["ip"] == [(2, 5008)]
    assert pii.base_spans("x " + "9" * 5000 + ".1.2.3") == {"email": [], "ip": [], "card": [], "phone": []}


def test_pieces_of_neighbouring_windows_are_joined():
    assert pii.joined([(35, 160, 125.0, False, True), (96, 256, 160.0, True, True), (192, 352, 80.0, True, True), (288, 535, 247.0, True, False)]) == [(35, 535, (125 + 160 + 80 + 247) / (125 + 160 + 160 + 247))]
    assert pii.joined([(10, 20, 10.0, False, False), (15, 30, 15.0, False, False)]) == [(10, 20, 1.0), (15, 30, 1.0)]
    assert pii.joined([(90, 130, 40.0, False, False), (96, 130, 34.0, True, False), (140, 150, 10.0, False, False)]) == [(90, 130, 1.0), (140, 150, 1.0)]


def test_base_spans_of_examples():
    t = "a.b+c@mail1.example.com, 10.0.0.1 999.1.1.1, 4111 1111 1111 1111 +1 (415) 555-2671 +123"
    found = pii.base_spans(t)
    assert [len(found[k]) for k in pii.KINDS[:4]] == [1, 1, 1, 1]
    assert pii.digest(found).startswith("email:0:23,ip:25:33,card:")
    assert pii.masked(t, found) == "[EMAIL], [IP] 999.1.1.1, [CARD] [PHONE] +123"


@pytest.fixture(scope="module")
def tagger():
    prose = ["the quick brown fox jumps over the lazy dog and then it runs away from here to there " * 5] * 20
    t = pii.Tagger()
    t.train(*pii.labelled_windows(prose, count=900), epochs=14)
    return t


def test_tagger_learns_and_spares_prose(tagger):
    prose = ["some other plain prose that holds nothing of interest to anyone at all " * 6] * 5
    x, y = pii.labelled_windows(prose, count=120, seed=99)
    tags, sure = tagger.decode(x)
    assert (tags == y).mean() > 0.95 and sure.min() >= 0 and sure.max() <= 1.001
    docs = ['and then token = "04dbebab91ab85687d33eeaaf9ac699e1188f962" came after that', "plain words only " * 30, "in 1999 version 2.0 of it, page 12"]
    found, base = pii.spans_of(docs, tagger)
    assert any(a <= 18 and b >= 58 for a, b in found[0].get("secret", [])), found[0]
    assert not any(found[1].values()) and base == ["", "", ""]


@pytest.mark.parametrize("size", [66, 100, 400])
def test_long_secrets_leave_no_holes(tagger, size):
    """Whatever the place in the windows, a found secret is one span."""
    rng = random.Random(size)
    value = "".join(rng.choice("0123456789abcdef") for _ in range(size))
    docs = ["x" * 0 + "some words of prose " * 6 + "and " * (k // 4) + "z" * (k % 4) + f' token = "{value}" and more prose after it' for k in range(0, 96, 7)]
    found, _ = pii.spans_of(docs, tagger)
    whole = 0
    for text, f in zip(docs, found, strict=True):
        at = text.index(value)
        inside = [(a, b) for a, b in f.get("secret", []) if a < at + size and b > at]
        assert len(inside) <= 1
        whole += inside == [(at, at + size)] or (len(inside) == 1 and inside[0][0] <= at and inside[0][1] >= at + size)
    assert whole >= 0.8 * len(docs)


def test_windows_for_secrets_without_digits():
    assert pii.windows_with_signs('token = "' + "abcdefgh" * 5 + '"') and pii.windows_with_signs("name [ AT ] host") and not pii.windows_with_signs("a key word about a token of thanks")


def test_tagger_gradient():
    """The gradient of the chain's likelihood against finite differences."""
    rng = np.random.default_rng(0)
    t = pii.Tagger(1)
    x, y = rng.integers(0, pii.SYMBOLS, (3, 7)), np.zeros((3, 7), np.int64)

    def loss():
        e, *_ = t._emit(x.T)
        _, _, z = t._passes(e)
        return float(z.sum() - np.take_along_axis(e, y.T[:, :, None], 2).sum() - t.p["move"][y.T[:-1], y.T[1:]].sum())

    e, both, *_ = t._emit(x.T)
    a, b, z = t._passes(e)
    slope = np.exp(a + b - z[None]) - np.eye(pii.TAGS)[y.T]
    g = np.tensordot(both, slope, ((0, 1), (0, 1)))
    w, eps = t.p["out"], 1e-2
    for i, j in ((0, 0), (5, 1), (17, 3)):
        old = w[i, j]
        w[i, j] = old + eps
        up = loss()
        w[i, j] = old - eps
        down = loss()
        w[i, j] = old
        assert abs((up - down) / (2 * eps) - g[i, j]) < 2e-2 * max(1, abs(g[i, j]))


def test_windows_with_signs_cover_every_sign():
    text = "x" * 1000 + "7" + "y" * 500 + "@" + "z" * 333
    starts = pii.windows_with_signs(text)
    for at in (1000, 1501):
        assert any(s <= at < s + pii.WINDOW for s in starts)
    assert pii.windows_with_signs("no sign here") == [] and pii.windows_with_signs("7") == [0]


def test_reconcile_takes_the_heaviest_set():
    c = [(0, 10, "card", 5.0), (8, 20, "phone", 6.0), (10, 20, "ip", 4.0)]
    assert pii.reconcile(c, []) == [(0, 10, "card"), (10, 20, "ip")]
    assert pii.reconcile(c, [(9, 11)]) == []


@settings(max_examples=100, deadline=None)
@given(st.lists(st.sampled_from(["a", "b", "C", "é1", "x-y"]), max_size=40), st.lists(st.lists(st.sampled_from(["a", "b", "c"]), min_size=1, max_size=5), max_size=5))
def test_wu_manber(words, items):
    items = [(str(i), " ".join(w)) for i, w in enumerate(items)]
    patterns = decontam.patterns_of(items, window=3)
    doc = decontam.words_of(" ".join(words))
    found = sorted((a, b, p) for a, b, p in decontam.WuManber(patterns).search(doc))
    want = sorted((i, i + len(p), p) for p in patterns for i in range(len(doc) - len(p) + 1) if tuple(doc[i : i + len(p)]) == p)
    assert found == want


def test_words_of_benchmark_rule():
    assert decontam.words_of("A-b É9_z\x00q") == [b"a", b"b", "É9".encode(), b"z", b"q"]
    assert decontam.words_of(None) == [] and decontam.patterns_of([("1", ""), ("2", "...")]) == {}


def brute_fingerprint(text):
    words = re.findall(rb"[^\x20\x09-\x0D]+", re.sub(rb"[A-Z]", lambda m: m[0].lower(), (text or "").encode()))
    if not words:
        return 0
    shingles = [b" ".join(words[i : i + 4]) for i in range(len(words) - 3)] or [b" ".join(words)]
    h = [xxhash.xxh64_intdigest(s, 42) for s in shingles]
    return sum(1 << k for k in range(64) if 2 * sum(x >> k & 1 for x in h) > len(h))


@settings(max_examples=100, deadline=None)
@given(texts)
def test_fingerprint(t):
    assert simhash.fingerprint(t) == brute_fingerprint(t)


def test_vantage_tree_connects_what_is_near():
    rng = np.random.default_rng(3)
    base = rng.integers(0, 1 << 63, 300, dtype=np.uint64)
    near = base[:60] ^ (np.uint64(1) << rng.integers(0, 63, 60).astype(np.uint64))
    points = np.unique(np.concatenate([base, near]))
    a, b = simhash.links(points, 4, leaf=8)

    def groups(edges):
        parent = list(range(len(points)))

        def find(x):
            while parent[x] != x:
                x = parent[x]
            return x

        for i, j in edges:
            parent[find(i)] = find(j)
        return [find(i) for i in range(len(points))]

    got, want = groups(zip(a.tolist(), b.tolist(), strict=True)), groups([(i, j) for i in range(len(points)) for j in range(i) if int(points[i] ^ points[j]).bit_count() <= 4])
    pairs = lambda g: {(i, j) for i in range(len(g)) for j in range(i) if g[i] == g[j]}
    assert pairs(got) == pairs(want)


@pytest.mark.parametrize("count", [10, 10**6, 10**9, 10**11])
def test_cells_lose_no_pair(count):
    masks, bits = simhash.cells(count, 4000, 4)
    rng = np.random.default_rng(1)
    x = rng.integers(0, 1 << 63, 200, dtype=np.uint64)
    y = x.copy()
    for _ in range(4):
        y ^= np.uint64(1) << rng.integers(0, 64, 200).astype(np.uint64)
    assert (simhash.shards_of(x, masks, bits) == simhash.shards_of(y, masks, bits)).any(axis=0).all()


def test_compact_windows_hold_every_run_once():
    rng = np.random.default_rng(2)
    values = rng.integers(0, 1000, 60).astype(np.uint64)
    windows = passages.compact_windows(values, 10)
    for i in range(60):
        for j in range(i + 9, 60):
            holds = [w for w in windows.tolist() if w[0] <= i <= w[1] <= j <= w[2]]
            assert len(holds) == 1 and values[holds[0][1]] == values[i : j + 1].min()


def slow_windows(values, shortest):
    """The upper part of the Cartesian tree by splitting at the leftmost smallest value again and again."""
    out, stack = [], [(0, len(values))]
    while stack:
        a, b = stack.pop()
        if b - a >= shortest:
            c = a + int(np.argmin(values[a:b]))
            out.append([a, c, b - 1])
            stack += [(a, c), (c + 1, b)]
    return sorted(out, key=lambda w: w[1])


@settings(max_examples=200, deadline=None)
@given(st.lists(st.integers(0, 6), max_size=60), st.integers(2, 12))
def test_compact_windows_with_ties(values, shortest):
    assert passages.compact_windows(np.array(values, np.uint64), shortest).tolist() == slow_windows(np.array(values), shortest)


def test_compact_windows_of_a_repeated_word_take_linear_time():
    import time

    values = np.zeros(400_000, np.uint64)
    start = time.process_time()
    assert len(passages.compact_windows(values, 11)) == 400_000 - 10
    assert time.process_time() - start < 5


def test_pack_round_trip_and_saturation():
    w = np.array([[0, 5, 9], [100, 100, 100], [0, 1 << 40, 1 << 41]])
    l, c, r, behind = passages.unpack(passages.pack(w, (1 << 41) + 1))
    assert [x.tolist()[:2] for x in (l, c, r)] == [[0, 100], [5, 100], [9, 100]] and behind.tolist() == [63] * 3
    assert c[2] == 1 << 40 and 0 <= l[2] <= c[2] <= r[2] <= 1 << 41


def test_verify_finds_the_common_part():
    a, b = np.arange(200), np.concatenate([np.arange(500, 540), np.arange(60, 130), np.arange(900, 950)])
    assert passages.verify(a, b, 0.8, 46) == [(60, 130, 40, 110)]
    assert passages.verify(np.arange(100), np.arange(200, 300), 0.8, 46) == []


def test_word_hashes_follow_the_words():
    a, b = passages.shingle_hashes("One two three, four five six"), passages.shingle_hashes("zero one TWO three four FIVE")
    assert len(a) == 2 and len(b) == 2 and a[0] == b[1]
    assert len(passages.shingle_hashes(None)) == 0


def brute_base(text):
    words = re.findall(r"[^\x20\x09-\x0D]+", text or "")
    lines = [x for x in (text or "").split("\n") if re.search(r"[^\x20\x09-\x0D]", x)]
    win = [tuple(words[i : i + 3]) for i in range(len(words) - 2)]
    hit = {i + k for i, w in enumerate(win) if win.count(w) > 1 for k in range(3)}
    return len(words), sum(map(len, words)), len(re.findall(r"[#*$%&|<>]", text or "")), sum(x in lines[:i] for i, x in enumerate(lines)), len(hit)


@settings(max_examples=200, deadline=None)
@given(st.text(alphabet="ab #\n\t é", max_size=60))
def test_base_counts(t):
    assert quality_rules.measure(t)[:5] == brute_base(t)


def test_expectation_maximisation_finds_bad_rules():
    rng = random.Random(1)
    counts = {}
    truth = [0.95, 0.9, 0.9, 0.85, 0.8, 0.75, 0.9, 0.6, 0.9, 0.85, 0.8]
    for _ in range(6000):
        good = rng.random() < 0.7
        v = tuple((1 if good == (rng.random() < a) else -1) if rng.random() < 0.8 else 0 for a in truth)
        counts[v] = counts.get(v, 0) + 1
    prior, rates = quality_rules.fit(list(counts.items()))
    right = sum(n * ((quality_rules.posterior(v, prior, quality_rules.weights(rates)) >= 0.5) == (sum(v) > 0)) for v, n in counts.items())
    assert 0.6 < prior < 0.85 and right > 0.9 * 6000
    best, worst = rates[0], rates[7]
    assert best[1][0] - best[0][0] > worst[1][0] - worst[0][0]
    assert quality_rules.fit([])[0] == 0.85


PAGE = """<!DOCTYPE html><html><head><title>T</title><style>p{}</style><script>var a="<p>no</p>";</script></head><body>
<header><h2>My site</h2></header><nav><ul><li><a href=/a>Home</a></li><li><a href=/b>About</a></li></ul></nav>
<div class="cookie-banner">We use cookies on this site, please accept.</div><form action=/s><label>Search this site</label><input></form>
<main><article><h1>The &amp; title</h1><p>First   paragraph with <b>bold</b>
and <a href=x>a link</a>.<p>Second one, 1 &lt; 2 and it goes on.<div class="advert">Buy this thing now, it is cheap.</div><p>Last words here.</article></main>
<aside>Related stuff you may like to read.</aside><section id="comments"><article class="comment"><p>I liked this article a lot, thank you so much for it.</p></article></section>
<!-- <p>hidden</p> --><footer>&copy; me 2020, all rights reserved.</footer>"""


def test_extraction():
    assert html_extract.main_text(PAGE) == "The & title First paragraph with bold and a link. Second one, 1 < 2 and it goes on. Last words here."
    assert html_extract.main_text(None) == "" == html_extract.main_text("<p>  </p>")
    assert html_extract.main_text("<article><p>a < b and <unclosed") != None  # noqa: E711


LABELLED = [
    # the words say one thing, the surroundings another
    ("<main><h1>News</h1><p>Short bit</p><p>A long sentence that ends here as prose does, with a full stop.</p><p>Tiny</p></main>", ["News", "Short bit", "A long sentence that ends here as prose does, with a full stop.", "Tiny"]),
    ("<nav><p>We have written a long sentence here, which ends as prose does.</p></nav><article><p>Body text of the page, which is short.</p></article>", ["Body text of the page, which is short."]),
    ("<article><p>One sentence of the story stands here.</p><div class=promo><p>Buy the new thing, it is the best one of all.</p></div><p>ok</p></article>", ["One sentence of the story stands here.", "ok"]),
    ("<div id=content><ul><li>red</li><li>green</li></ul><p>And this is how the list goes on in words.</p></div><div class=footer>All rights are reserved by us, since this year.</div>", ["red", "green", "And this is how the list goes on in words."]),
]


def test_the_cut_overrules_the_classifier():
    changed = 0
    for page, want in LABELLED:
        found = html_extract.blocks_of(page)
        labels = html_extract.labels_of(found)
        assert [b.text for b, k in zip(found.blocks, labels, strict=True) if k] == want
        changed += sum((html_extract.score(b) > 0) != k for b, k in zip(found.blocks, labels, strict=True))
    assert changed >= 6


def test_deeply_nested_pages_take_linear_time():
    import time

    start = time.process_time()
    assert html_extract.main_text("<div>" * 20_000 + "<article><p>A text, deep down.</p></article>" + "<form>" * 5000) == "A text, deep down."
    assert html_extract.main_text("<b>" * 20_000 + "<p>Words of a page, in bold.</p>" * 50).count("bold") == 50
    assert time.process_time() - start < 5


def test_minimum_cut_is_minimal():
    rng = random.Random(7)
    for _ in range(200):
        n = rng.randint(1, 7)
        unary = [rng.uniform(-2, 2) for _ in range(n)]
        edges = [(i, j, rng.uniform(0, 2)) for i in range(n) for j in range(i) if rng.random() < 0.5]
        cost = lambda x: sum(max(0, -u) if s else max(0, u) for u, s in zip(unary, x, strict=True)) + sum(c for i, j, c in edges if x[i] != x[j])  # noqa: B023, E731
        best = min(cost([bool(m >> i & 1) for i in range(n)]) for m in range(1 << n))
        assert abs(cost(html_extract.cut(unary, edges)) - best) < 1e-6


def test_line_chain_marginals_by_enumeration():
    rng = np.random.default_rng(0)
    e, stay = rng.normal(size=(1, 5)), np.array([0.7, 1.3])
    odds = line_quality.marginals(e, np.ones((1, 5), bool), stay)[0]
    z, good = 0.0, np.zeros(5)
    for m in range(32):
        y = [m >> i & 1 for i in range(5)]
        s = sum(e[0, i] * y[i] for i in range(5)) + sum(stay[y[i]] * (y[i] == y[i + 1]) for i in range(4))
        z += np.exp(s)
        good += np.exp(s) * np.array(y)
    assert np.allclose(line_quality.sigmoid(odds[0]), good / z)


def test_line_chain_learns():
    good = ["This is a fine line of text, with words.\nAnd here is another one that ends well."] * 40
    bad = ["THIS!! IS!! LOUD!! TEXT!!\nAND!! MORE!! OF!! IT!!", "a a a a a a a a a a\nb b b b b b b b b b"] * 20
    docs, y = good + bad, np.array([1.0] * 40 + [0.0] * 40)
    w, stay = line_quality.fit(docs, y)
    s, bad = line_quality.scores([*docs, "", None], w, stay)
    assert ((s[:80] >= 0.5) == y).all() and 0 <= s[-1] <= 1 and s[-1] == s[-2]
    assert bad[:40].max() == 0 and bad[40:80].min() == 2


def test_line_scores_in_blocks_equal_whole_features():
    rng = np.random.default_rng(1)
    docs = ["\n".join(f"line {i} {'x!' * int(k)}" for i, k in enumerate(rng.integers(0, 9, n))) for n in (1, 3, 9000, 2)]
    w, stay = rng.normal(size=3 * line_quality.WIDTH + 1), np.array([0.4, 0.9])
    x, size, first = line_quality.features(docs)
    got, _ = line_quality.scores(docs, w, stay)
    for k in range(4):
        rows = slice(first[k], first[k + 1])
        p = line_quality.sigmoid(line_quality.marginals((x[rows] @ w)[None], np.ones((1, first[k + 1] - first[k]), bool), stay)[0])[0]
        assert abs(got[k] - (p * size[rows]).sum() / size[rows].sum()) < 1e-5


def test_line_scores_of_very_many_short_lines_are_bounded():
    import tracemalloc

    text = "a\n" * 40_000
    tracemalloc.start()
    line_quality.scores([text], np.zeros(3 * line_quality.WIDTH + 1), np.zeros(2))
    peak = tracemalloc.get_traced_memory()[1]
    tracemalloc.stop()
    assert peak < 25e6


def test_edit_counts_follow_recounts():
    c = edit_counts.PieceCounter(_tokenizer_assets.path("byte_bpe_50k.tiktoken"), _tokenizer_assets.PATTERN)
    rng = random.Random(3)
    al = "abc  \n\n12'sé.,日  \t"
    for n in range(400):
        s = "".join(rng.choice(al) for _ in range(rng.choice([0, 3, 30, 300, 2000 if n % 20 == 0 else 50])))
        counted = edit_counts.CountedText(s, c)
        for _ in range(5):
            a = rng.randint(0, len(s))
            b = min(len(s), a + rng.choice([0, 1, 3, 20, 100]))
            new = "".join(rng.choice(al) for _ in range(rng.choice([0, 1, 2, 10])))
            counted.edit(a, b, new)
            s = s[:a] + new + s[b:]
            assert [p for leaf in counted.pieces for p in leaf] == c.split.findall(s)
            assert counted.n_tokens == len(c.encoding.encode_ordinary(s))
    lines = "the same line again\n" * 20_000
    import time

    start, counted = time.process_time(), edit_counts.CountedText(lines, c)
    edits = edit_counts.cleanup_edits(lines)
    for a, b, new in reversed(edits):
        counted.edit(a, b, new)
    assert counted.n_tokens == len(c.encoding.encode_ordinary(edit_counts.apply_edits(lines, edits))) and time.process_time() - start < 20
    long = "some words here and there. " * 3000
    counted = edit_counts.CountedText(long, c)
    counted.edit(40_000, 40_010, "X")
    assert counted.reencoded < 20 and hashlib.sha256("".join(p for x in counted.pieces for p in x).encode()).digest() == hashlib.sha256((long[:40_000] + "X" + long[40_010:]).encode()).digest()


def test_links_hang_groups_together():
    rng = np.random.default_rng(6)
    key, doc = np.sort(rng.integers(0, 12, 300)), rng.integers(0, 25, 300)
    order = np.lexsort((doc, key))
    key, doc = key[order], doc[order]
    i, j = passages.chained(key, doc)
    assert (key[i] == key[j]).all() and (doc[i] < doc[j]).all() and len(i) < 2 * 300
    for k in range(12):
        members = sorted(set(doc[key == k].tolist()))
        linked = {(int(doc[a]), int(doc[b])) for a, b in zip(i, j, strict=True) if key[a] == k}
        assert set(zip(members, members[1:], strict=False)) == linked


def surroundings_with_passages(n, seed=3):
    """Rows that share the 11 shingles of their key; some share more."""
    rng = np.random.default_rng(seed)
    x = rng.integers(1, 1 << 32, (n, passages.WIDTH)).astype(np.uint32)
    x[:, 40:51] = x[0, 40:51]
    x[17, 10:60] = x[25, 10:60]  # equal over 50 shingles
    x[30, 45:91], x[39, 45:91] = x[20, 45:91], x[20, 45:91]
    x[6, 25:66] = x[7, 25:66]  # not equal over 46 shingles, but similar
    x[40:46, 20:70] = x[40, 20:70]  # a passage of several
    x[46, 22:70] = x[40, 22:70]
    at = passages.pack(np.tile([95, 100, 105], (n, 1)), 1000)
    return x, at, [(6, 7), (17, 25), (20, 30, 39), tuple(range(40, 47))]


def classes_of(found, n):
    root = list(range(n))
    for a, b in zip(found.column("a").to_pylist(), found.column("b").to_pylist(), strict=True):
        if b is not None:
            low, high = sorted((root[a], root[b]))
            root = [low if r == high else r for r in root]
    return [tuple(i for i in range(n) if root[i] == r) for r in sorted(set(root)) if root.count(r) > 1]


@pytest.mark.parametrize("n", [48, 300])
def test_surroundings_of_a_group(n):
    """Rows with an equal or similar passage hang together, and rows without any stay apart, in small and large groups."""
    x, at, want = surroundings_with_passages(n)
    doc = np.arange(n)
    large = passages.compare_large(doc, at, x, 0.8, 46)
    assert classes_of(large, n) == want
    assert classes_of(passages.compare_small(np.zeros(n, np.int64), doc, at, x, 0.8, 46), n) == want if n <= passages.GROUP else True
    places = {r["a"]: (r["start"], r["end"]) for r in large.to_pylist() if r["b"] is None}
    assert set(places) == {i for w in want for i in w} and places[17] == (100 - 45 + 10, 100 - 45 + 60 + 4)


def test_rows_that_are_alike_share_the_links_of_one():
    """Two frequent lines make equal masks that aren't similar themselves; a row similar to one is similar to all."""
    rng = np.random.default_rng(4)
    x = rng.integers(1, 1 << 32, (60, passages.WIDTH)).astype(np.uint32)
    line = rng.integers(1, 1 << 32, passages.WIDTH).astype(np.uint32)
    x[:, 20:61] = line[20:61]
    at = passages.pack(np.tile([95, 100, 105], (60, 1)), 1000)
    assert classes_of(passages.compare_large(np.arange(60), at, x, 0.8, 46), 60) == [tuple(range(60))]
    x[:, 35:38] = rng.integers(1, 1 << 32, (60, 3))
    assert classes_of(passages.compare_large(np.arange(60), at, x, 0.8, 46), 60) == []


def brute_similar(a, b, shortest=46, similarity=0.8):
    """Whether any two ranges that are long enough are similar; all lengths, all places."""
    best = 0.0
    for i in range(len(a) - shortest + 1):
        for j in range(i + shortest, len(a) + 1):
            x = set(a[i:j].tolist())
            for size in range(shortest, min(len(b), int((j - i) / similarity) + 1) + 1):
                has = np.concatenate([[0], np.cumsum([t in x for t in b.tolist()])])
                both = has[size:] - has[:-size]
                best = max(best, float((both / (len(x) + size - both)).max()))
                if best >= similarity:
                    return True
    return False


def shingled(words):
    return np.array([hash(tuple(words[i : i + 5])) & 0xFFFFFFFF for i in range(len(words) - 4)], np.int64)


@pytest.mark.parametrize("words", [8, 10, 14])
def test_verify_with_an_insertion(words):
    a = [f"w{i}" for i in range(90)]
    b = a[:45] + [f"new{i}" for i in range(words)] + a[45:]
    x, y = shingled(a), shingled(b)
    assert 82 / (86 + 86 + words - 82) < 0.8 or (passages.verify(x, y, 0.8, 46) and passages.verify(y, x, 0.8, 46))


def test_verify_against_brute_force():
    rng = random.Random(8)
    for n in range(40):
        words = [f"w{i}" for i in range(rng.randint(50, 62))]
        other = list(words)
        for _ in range(rng.randint(1, 2)):
            at = rng.randrange(len(other))
            other[at : at + rng.choice([0, 1, 1])] = [f"n{n}{k}" for k in range(rng.choice([0, 1, 3, 6]))]
        x, y = shingled(words), shingled([f"p{i}" for i in range(rng.randint(0, 4))] + other)
        assert bool(passages.verify(x, y, 0.8, 46)) == brute_similar(x, y), n


def test_windows_of_many_texts_at_once():
    """A slice of texts is answered in a few array steps, and gives each text's own windows."""
    import pyarrow as pa
    from terrajoin.llm import passages as P

    rng = np.random.default_rng(4)
    word = lambda n, m: " ".join(f"w{i}" for i in rng.integers(0, m, n))
    texts = [None, "", "a b", word(49, 99), word(50, 99), *(word(int(n), 300) for n in rng.integers(40, 400, 60)), "x y z " * 90, word(3000, 5)]
    want = []
    for i, t in enumerate(texts):
        tokens = P.shingle_hashes(t)
        found = P.compact_windows(tokens, P.SPAN) if len(tokens) >= 46 else np.zeros((0, 3), np.int64)
        found = found[(found[:, 1] >= P.CONTEXT) & (found[:, 1] + P.CONTEXT < len(tokens))]
        if len(found):
            key, sign = P.rolled(tokens, found[:, 1], P.CONTEXT, P.AROUND)
            want += zip(key.view(np.int64).tolist(), sign.view(np.int64).tolist(), [i] * len(found), P.pack(found, len(tokens)).tolist(), strict=True)
    calls, frame = [], type("Frame", (), {"mapInArrow": lambda self, run, ddl: run})()
    plain, P.rolled = P.rolled, lambda *a: calls.append(1) or plain(*a)
    try:
        got = [r for b in P.windows_of(frame)(pa.table({"doc_id": pa.array(range(len(texts)), pa.int64()), "text": texts}).to_batches()) for r in zip(*(c.to_pylist() for c in b.columns), strict=True)]
    finally:
        P.rolled = plain
    assert got == want and len(calls) == 1
    x = rng.integers(1, 9, (7, P.WIDTH)).astype("<u4")
    assert (P.as_matrix(P.as_binary(x)) == x).all() and (P.as_matrix(P.as_binary(x).slice(2, 3)) == x[2:5]).all()


def test_near_pairs_are_met_once_and_not_after_they_hang_together():
    """A group of rows that share most of their tokens: each pair once, those that share most first, and none whose rows
    were joined meanwhile."""
    rng = np.random.default_rng(5)
    base = np.arange(1, passages.WIDTH + 1)
    x = np.stack([np.where(rng.random(passages.WIDTH) < 0.3, rng.integers(1000, 1400, passages.WIDTH), base) for _ in range(60)]).astype("<u4")
    shared = {(i, j): len(set(x[i].tolist()) & set(x[j].tolist())) for i in range(60) for j in range(i)}
    want = {(min(p), max(p)) for p, n in shared.items() if n >= passages.COMMON}
    for most in (1 << 20, 50):
        got = [(min(p), max(p)) for a, b in passages.near_pairs(x, lambda: np.arange(60), most, 7) for p in zip(a.tolist(), b.tolist(), strict=True)]
        assert len(got) == len(set(got)) and set(got) == want
    label, met = np.arange(60), 0
    for a, b in passages.near_pairs(x, lambda: label.copy(), 1 << 20, 1):
        met += len(a)
        label[label == label[b[0]]] = label[a[0]]
    assert met <= 59


def test_roots_of_links():
    rng = np.random.default_rng(3)
    for a, b in ((np.arange(5000), np.arange(5000) + 1), (rng.integers(0, 400, 300), rng.integers(0, 400, 300)), (np.empty(0, np.int64), np.empty(0, np.int64))):
        least = {int(v): int(v) for v in np.concatenate([a, b])}
        for _ in range(len(a) if len(a) < 1000 else 1):
            for i, j in zip(a.tolist(), b.tolist(), strict=True):
                least[i] = least[j] = min(least[i], least[j])
        assert dict(zip(*(x.tolist() for x in passages.roots_of(a, b)), strict=True)) == least
