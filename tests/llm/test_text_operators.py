"""Text operators against brute force, libraries and edge cases."""

import hashlib
import random
import re
from collections import Counter

import numpy as np
import pytest
import xxhash
from pyspark.sql import functions as F

from symrank.llm import bpe, common, decontaminate, exact_dedup, html_text, language, licenses, simhash, suffix_dedup, viterbi, warc

P = pytest.importorskip("symrank._tokenizer_assets")
WORDS = "the of and to in that is was for with alpha beta gamma delta omega kappa sigma lambda theta zeta".split()
SCHEMA = "doc_id long, text string, lang string, source string, n_chars long"


def prose(rng, n):
    return " ".join(rng.choice(WORDS) + str(rng.randrange(60)) for _ in range(n))


def edge_texts():
    """Nulls, empties, ties, repeated rows, odd letters and one very long text."""
    rng = random.Random(4)
    base = prose(rng, 120)
    texts = [None, "", " \n\t ", "a", "A", "é", base, base, base.upper(), base + " x", "prefix " + base, prose(rng, 40_000), "😀 ok", "MIT License\x00 x", base[:49], base[:50], base[:51], "line one that is long enough to be found again and again, twice.\n" * 3]
    return texts + [texts[6]]


@pytest.fixture(scope="module")
def edges(spark):
    rows = [(i if i != 5 else None, t, "en" if i % 3 else None, None, i) for i, t in enumerate(edge_texts())]
    rows.append(rows[6])  # a repeated row
    df = spark.createDataFrame(rows, SCHEMA)
    # names that the operators use inside
    return df.withColumns({n: F.lit("clash") for n in ("id", "digest", "keep_id", "fp", "component", "raw", "spans", "w", "copies", "n", "host")})


@pytest.fixture(scope="module")
def empty(spark):
    return spark.createDataFrame([], SCHEMA)


def lower(t):
    return "".join(c.lower() if "A" <= c <= "Z" else c for c in t or "")


def documents(spark, sf):
    return common.table(spark, sf, "documents")


# ---------------------------------------------------------------- exact dedup

def brute_exact(rows):
    groups = {}
    for r in rows:
        groups.setdefault(hashlib.sha256(lower(r.text).encode()).hexdigest(), []).append(r.doc_id)
    return groups


@pytest.mark.parametrize("counters", [1, 2, 1024])
def test_exact_dedup(spark, edges, counters):
    groups = brute_exact(edges.select("doc_id", "text").collect())
    found = exact_dedup.exact_duplicates(spark, edges, counters=counters).collect()
    assert len(found) == edges.count()
    for digest, ids in groups.items():
        rows = [r for r in found if r.text_sha256 == digest]
        keep = max((i for i in ids if i is not None), default=None)
        assert {(r.keep_id, r.group_size) for r in rows} == {(keep, len(ids))}
        assert [r.doc_id for r in rows if r.kept] == [keep]


def test_misra_gries_finds_every_heavy_key():
    rng = random.Random(0)
    keys = [b"hot"] * 400 + [b"warm"] * 150 + [str(rng.randrange(10_000)).encode() for _ in range(1000)]
    rng.shuffle(keys)
    held = exact_dedup.misra_gries(((k, 1) for k in keys), 20)
    assert {b"hot", b"warm"} <= held.keys() and len(held) <= 20


def test_empty_tables(spark, empty):
    assert exact_dedup.exact_duplicates(spark, empty).collect() == []
    assert simhash.near_duplicates(spark, empty).collect() == []
    assert suffix_dedup.remove_repeats(spark, empty).collect() == []
    assert licenses.scan_licenses(empty).collect() == []
    assert viterbi.count_tokens(spark, empty, [("<unk>", 0.0), ("a", -1.0)]).collect() == []
    assert bpe.encode_documents(spark, empty, bpe.read_spec(P.path("word_bpe_49k.json"))).collect() == []
    items = spark.createDataFrame([], "item_id long, text string")
    assert decontaminate.benchmark_matches(spark, empty, items).collect() == []
    model = language.train(spark, empty, ["a", "b"])
    assert language.identify(spark, empty, model).collect() == []
    pages = spark.createDataFrame([], "page_id long, url string, html string")
    assert html_text.extract(spark, pages).collect() == []
    assert warc.read_records(spark, warc.write_archives(spark, pages, warc.archive_folder(spark))).collect() == []


# ---------------------------------------------------------------- SimHash

def brute_print(text):
    w = [x for x in re.split("[\x20\x09-\x0d]+", lower(text)) if x]
    if not w:
        return 0
    h = [xxhash.xxh64_intdigest(" ".join(w[i : i + 3]).encode(), 42) for i in range(max(1, len(w) - 2))]
    return sum(1 << b for b in range(64) if 2 * sum(v >> b & 1 for v in h) > len(h))


def brute_components(prints):
    ids = sorted(prints)
    up = {i: i for i in ids}

    def root(x):
        while up[x] != x:
            x = up[x]
        return x

    v = np.array([prints[i] for i in ids], np.uint64)
    for a in range(len(ids)):
        for b in np.flatnonzero(np.bitwise_count(v[a + 1 :] ^ v[a]) <= 2) + a + 1:
            x, y = sorted((root(ids[a]), root(ids[b])))
            up[y] = x
    return {i: root(i) for i in ids}


@pytest.mark.parametrize("subtrie", [1, 20_000])
def test_simhash(spark, sf, subtrie):
    docs = documents(spark, sf)
    prints = {r.doc_id: brute_print(r.text) for r in docs.collect()}
    expected = brute_components(prints)
    for r in simhash.near_duplicates(spark, docs, subtrie=subtrie).collect():
        assert int(r.fingerprint, 16) == prints[r.doc_id] and len(r.fingerprint) == 16
        assert r.component_id == expected[r.doc_id]


def test_simhash_edges(spark, edges):
    rows = edges.select("doc_id", "text").collect()
    found = simhash.near_duplicates(spark, edges).collect()
    assert len(found) == len(rows)
    by = {r.doc_id: r for r in found}
    assert by[0].fingerprint == by[1].fingerprint == by[2].fingerprint == "0" * 16
    assert by[0].component_id == by[1].component_id == by[2].component_id == 0
    assert by[6].component_id == by[7].component_id == by[8].component_id == 6


@pytest.mark.parametrize("subtrie", [3, 20_000])
def test_trie_join_on_dense_clusters(spark, subtrie):
    rng = np.random.default_rng(3)
    seeds = rng.integers(0, 1 << 63, 12, dtype=np.uint64)
    values = set()
    for s in seeds:
        for _ in range(40):
            v = int(s)
            for b in rng.choice(64, int(rng.integers(0, 5)), replace=False):
                v ^= 1 << int(b)
            values.add(v)
    prints = dict(enumerate(sorted(values)))
    signed = [(i, v - (1 << 64) if v >> 63 else v) for i, v in prints.items()]
    df = spark.createDataFrame(signed, "id long, fp long")
    links = simhash.trie_links(spark, df, subtrie=subtrie)
    found = {r.node: r.component for r in common.components(spark, links, "a", "b").collect()}
    assert {i: found.get(i, i) for i in prints} == brute_components(prints)


def test_components_of_chains(spark):
    edges = [(i, i + 1) for i in range(0, 60)] + [(100, 101), (101, 100), (7, 7)] + [(200, 200 + k) for k in range(1, 40)]
    found = {r.node: r.component for r in common.components(spark, spark.createDataFrame(edges, "a long, b long"), "a", "b").collect()}
    assert all(found[i] == 0 for i in range(61)) and found[101] == 100 and all(found[200 + k] == 200 for k in range(40))


# ---------------------------------------------------------------- repeated bytes

def brute_repeats(rows, size=50):
    seen, out = {}, {}
    for i, t in sorted(rows):
        b = (t or "").encode()
        cover = bytearray(len(b))
        for s in range(len(b) - size + 1):
            if seen.get(b[s : s + size], i) < i:
                cover[s : s + size] = b"\1" * size
        for s in range(len(b) - size + 1):
            seen.setdefault(b[s : s + size], i)
        spans = sum(1 for k, c in enumerate(cover) if c and not (k and cover[k - 1]))
        out[i] = (len(b), sum(cover), spans, hashlib.sha256(bytes(x for x, c in zip(b, cover) if not c)).hexdigest())
    return out


@pytest.mark.parametrize("all_hot", [False, True])
def test_repeats_on_documents(spark, sf, monkeypatch, all_hot):
    if all_hot:  # every key of several documents is dealt over tasks
        monkeypatch.setattr(suffix_dedup, "SAMPLE", 1)
        monkeypatch.setattr(suffix_dedup, "HOT_PART", 10**9)
    docs = documents(spark, sf)
    expected = brute_repeats([(r.doc_id, r.text) for r in docs.collect()])
    for r in suffix_dedup.remove_repeats(spark, docs).collect():
        assert (r.n_bytes, r.n_removed, r.n_spans, r.kept_sha256) == expected[r.doc_id]


def test_repeats_on_edges(spark, edges):
    rows = [(r.doc_id, r.text) for r in edges.select("doc_id", "text").collect()]
    expected = brute_repeats({(i, t) for i, t in rows if i is not None})
    found = suffix_dedup.remove_repeats(spark, edges).collect()
    assert len(found) == len(rows)
    for r in found:
        if r.doc_id is None:
            assert r.n_removed == 0
        else:
            assert (r.n_bytes, r.n_removed, r.n_spans, r.kept_sha256) == expected[r.doc_id]


def test_repeats_on_periodic_and_cut_texts(spark, monkeypatch):
    rng = random.Random(8)
    texts = ["ab" * 100, "ba" * 90, "a" * 60, "a" * 300, "é" * 40, "x" + "é" * 40] + [prose(rng, 30) for _ in range(5)]
    texts += [texts[k][rng.randrange(20) : rng.randrange(90, 200)] + prose(rng, 5) + texts[k + 1][10:95] for k in range(6, 10) for _ in range(5)]
    rows = list(enumerate(texts))
    expected = brute_repeats(rows)
    for r in suffix_dedup.remove_repeats(spark, spark.createDataFrame(rows, "doc_id long, text string")).collect():
        assert (r.n_bytes, r.n_removed, r.n_spans, r.kept_sha256) == expected[r.doc_id], texts[r.doc_id]


def test_a_passage_with_many_surroundings(spark, monkeypatch):
    monkeypatch.setattr(suffix_dedup, "SAMPLE", 1)
    monkeypatch.setattr(suffix_dedup, "CHUNK", 2_000)
    rng, passage = random.Random(9), prose(random.Random(2), 30)
    rows = [(k, prose(rng, 5) + passage[rng.randrange(8) :] + prose(rng, 5)) for k in range(80)]
    expected = brute_repeats(rows)
    hot = []
    keys = suffix_dedup.hot_keys
    monkeypatch.setattr(suffix_dedup, "hot_keys", lambda *a: hot.append(keys(*a)) or hot[-1])
    for r in suffix_dedup.remove_repeats(spark, spark.createDataFrame(rows, "doc_id long, text string")).collect():
        assert (r.n_bytes, r.n_removed, r.n_spans, r.kept_sha256) == expected[r.doc_id]
    assert len(hot) == 2 and hot[0] and hot[1]


# ---------------------------------------------------------------- BPE and token counts

def test_repeats_at_the_largest_threshold(spark):
    """Neighbourhoods of 140 bytes and windows of 80: what differs in their middle only is no repeat."""
    rng, pairs = random.Random(8), []
    while len(pairs) < 6:
        raw = bytes(rng.choice(b"abcdefghijklmnopqrstuvwxyz") for _ in range(140))
        h, c, _, _ = suffix_dedup.neighbourhoods([(0, 0, raw)], 80)
        other = raw[:40] + b"#" + raw[41:]
        g, d, _, _ = suffix_dedup.neighbourhoods([(0, 0, other)], 80)
        if len(h) == len(g) == 1 and h[0] == g[0]:
            assert c[0] != d[0]
            pairs += [raw, other]
    rows = [(k, raw.decode()) for k, raw in enumerate(pairs)]
    for size in (58, 64, 65, 80):
        docs = spark.createDataFrame(rows, "doc_id long, text string")
        found = {r.doc_id: (r.n_removed, r.n_spans, r.kept_sha256) for r in suffix_dedup.remove_repeats(spark, docs, threshold=size).collect()}
        kept = {}
        for i, t in rows:
            gone = {p for s in range(len(t) - size + 1) if any(t[s : s + size] in u for j, u in rows if j < i) for p in range(s, s + size)}
            kept[i] = (len(gone), sum(p - 1 not in gone for p in gone), hashlib.sha256("".join(x for p, x in enumerate(t) if p not in gone).encode()).hexdigest())
        assert found == kept, size


def odd_texts():
    rng = random.Random(1)
    out = ["", "  ", "<|startoftext|>Hello<|endoftext|> x<|endoftext|>", "ΑΣ ΣΑΣ İstanbul ǅ", "a\x1cb c\x1d", "it's I'LL we've ０１２ Ⅷ ²", "é é Å", "日本語テキスト 한국어", "👩‍👩‍👧", "x" * 3000, "　全角 nb​zw", "don't'''s 's", "<|endoftext|", "ﬁ ß ẞ", "▁x▁ y", "word\nnext", "<s> <unk> <0x41>"]
    for _ in range(150):
        out.append("".join(chr(rng.choice([rng.randrange(32, 127), rng.randrange(160, 880), rng.randrange(0x4E00, 0x4F00), 32, 10])) for _ in range(60)))
        out.append(" ".join("".join(rng.choice("etaoinshrdlu") for _ in range(rng.randrange(1, 14))) for _ in range(30)))
    return out


def test_bpe_equals_the_library(spark, sf):
    from tokenizers import Tokenizer

    path = P.path("word_bpe_49k.json")
    lib = Tokenizer.from_file(path)
    codec = bpe.Codec(bpe.read_spec(path))
    texts = odd_texts() + [r.text for r in documents(spark, sf).collect()]
    for t, (n, ids, decoded), e in zip(texts, codec.encode(texts), lib.encode_batch(texts, add_special_tokens=False)):
        assert ids == " ".join(map(str, e.ids)), t
        assert n == len(e.ids) and decoded == lib.decode(e.ids, skip_special_tokens=False)
        assert codec.decode(e.ids) == decoded


def test_bpe_border_rule_equals_plain_merging():
    codec = bpe.Codec(bpe.read_spec(P.path("word_bpe_49k.json")))
    rng = random.Random(2)
    inner, final = sorted(codec.inner), [x + "</w>" for x in sorted(codec.final)]
    for _ in range(5000):
        a, b = rng.choice(inner), rng.choice(rng.choice([inner, final]))
        assert codec.border_holds(a, b) == (codec.merge(codec.symbols(a) + codec.symbols(b)) == [a, b])


def test_bpe_rows(spark, edges):
    spec = bpe.read_spec(P.path("word_bpe_49k.json"))
    digests = {(r.doc_id, r.ids_sha256, r.n_tokens) for r in bpe.encode_documents(spark, edges, spec).collect()}
    tokens = bpe.encode_documents(spark, edges, spec, output="tokens").collect()
    assert len(tokens) == edges.count()
    assert {(r.doc_id, hashlib.sha256(" ".join(map(str, r.ids)).encode()).hexdigest(), len(r.ids)) for r in tokens} == digests
    with pytest.raises(ValueError):
        bpe.encode_documents(spark, edges, spec, output="nope")


def test_token_count_rows(spark, edges):
    counter = viterbi.Counter(viterbi.vocabulary_of(P.path("piece_bpe_32k.model")))
    rows = viterbi.count_tokens(spark, edges, viterbi.vocabulary_of(P.path("piece_bpe_32k.model"))).collect()
    expected = [(r.doc_id, *counter.count([r.text])[0]) for r in edges.collect()]
    assert sorted(map(str, expected)) == sorted(str((r.doc_id, r.n_tokens, r.best_score)) for r in rows)
    assert {r.n_tokens for r in rows if r.doc_id in (0, 1)} == {0}


def test_counts_equal_the_library(spark, sf):
    from tokenizers import Tokenizer, models, pre_tokenizers

    vocabulary = viterbi.vocabulary_of(P.path("piece_bpe_32k.model"))
    lib = Tokenizer(models.Unigram(vocabulary, 0, True))
    lib.pre_tokenizer = pre_tokenizers.Metaspace(replacement="▁", prepend_scheme="always", split=True)
    texts = odd_texts() + [r.text for r in documents(spark, sf).collect()]
    found = viterbi.Counter(vocabulary).count(texts)
    for t, (n, _), e in zip(texts, found, lib.encode_batch(texts, add_special_tokens=False)):
        assert n == len(e.ids), t


@pytest.mark.parametrize("seed", range(6))
def test_counts_with_ties_and_unknown_letters(seed):
    from tokenizers import Tokenizer, models, pre_tokenizers

    rng = random.Random(seed)
    pieces = {"<unk>": 0.0, "▁": -3.0} | {"".join(rng.choice("abc") for _ in range(rng.randrange(1, 4))): float(-rng.randrange(1, 4)) for _ in range(12)}
    vocabulary = list(pieces.items())
    lib = Tokenizer(models.Unigram(vocabulary, 0, False))
    lib.pre_tokenizer = pre_tokenizers.Metaspace(replacement="▁", prepend_scheme="always", split=True)
    texts = ["".join(rng.choice("abcx ") for _ in range(40)) for _ in range(200)]
    for t, (n, _), e in zip(texts, viterbi.Counter(vocabulary).count(texts), lib.encode_batch(texts, add_special_tokens=False)):
        assert n == len(e.ids), (t, e.tokens)


# ---------------------------------------------------------------- language

def brute_word(word, pieces, prob, outside):
    total = [1.0] + [0.0] * len(word)
    for end in range(1, len(word) + 1):
        for start in range(end):
            p = pieces.get(word[start:end])
            total[end] += total[start] * (prob[p] if p is not None else outside if end - start == 1 else 0.0)
    return total[-1]


def test_forward_sums_all_segmentations():
    model = language.fit(["▁", "a", "b", "ab", "ba", "▁a", "aba", "é"], {"x": {"ab": 5, "aba": 2, "éa": 1}, "y": {"ba": 7, "b": 1}})
    words = ["ab", "abab", "ba", "zq", "é", "a" * 90]
    for w, row in zip(words, model.learn(words)):
        for c in range(2):
            expected = brute_word("▁" + w, model.pieces, model.prob[:, c], language.OUTSIDE)
            assert row[c] == pytest.approx(np.log(expected), rel=1e-9)


def test_long_words_are_fitted_whole():
    rng = np.random.default_rng(3)
    model = language.fit(["▁", "a", "b", "ab", "ba", "aba"], {"x": {"abba": 5, "babab": 2}})
    prob = model.prob[:, 0]
    word = "".join(rng.choice(["a", "b"], 45))
    grid = model.grid(["▁" + word])
    a, _ = model.forward(["▁" + word], np.ones((8, 1)), grid)
    share = np.zeros(8)
    language.long_word(grid[0], prob, share, 3.0)
    # every letter lies in one piece of each segmentation
    sizes = np.array([len(p) for p in model.pieces] + [0, 1])
    assert (share * sizes).sum() == pytest.approx(3.0 * 46)
    # expected uses are the derivative of the word's log-probability
    score = lambda p: (lambda r: float(np.log(r[0][0, -1, 0]) + r[1][0, 0]))(model.forward(["▁" + word], p[:, None], grid))
    for k in range(6):
        more = prob.copy()
        more[k] *= 1 + 1e-6
        assert share[k] == pytest.approx(3.0 * (score(more) - score(prob)) / 1e-6, rel=1e-3, abs=1e-6)


def test_language_takes_letters_only(spark):
    model = language.fit(["▁", "a", "b", "ab"], {"x": {"ab": 5}})
    texts = ["² ½ ① Ⅷ ٣ 12 _", "ab²ab", "abab", "ab ab"]
    assert [language.letters(t) for t in texts] == [[], ["ab", "ab"], ["abab"], ["ab", "ab"]]
    rows = language.identify(spark, spark.createDataFrame(list(enumerate(texts)), "doc_id long, text string"), model).orderBy("doc_id").collect()
    assert [r.lang_pred for r in rows] == ["und", "x", "x", "x"]


def test_small_word_tables_change_nothing(spark, sf, monkeypatch):
    texts = [r.text for r in documents(spark, sf).orderBy("doc_id").limit(60).collect()]
    model = language.fit(language.pieces_of(P.path("piece_bpe_32k.model")), {"x": {"the": 5, "of": 2}, "y": {"der": 4}})
    whole = model.score(texts)
    monkeypatch.setattr(language, "TABLE_BYTES", 20_000)
    model.forget()
    assert [model.score([t]) for t in texts] == [([a], [pytest.approx(b)]) for a, b in zip(*whole)]
    spec = bpe.read_spec(P.path("word_bpe_49k.json"))
    whole = bpe.Codec(spec).encode(texts)
    codec = bpe.Codec(spec, 80_000)
    assert [codec.encode([t])[0] for t in texts] == whole and codec.known.held < 3_000_000


def test_sample_is_a_share_of_each_language(spark):
    rows = [(i, f"word{'abcdefghij'[i % 10]} common", "en") for i in range(3000)] + [(i, "autre", "fr") for i in range(20)] + [(None, "noch", "de")] * 5
    docs = spark.createDataFrame(rows, "doc_id long, text string, lang string")
    model = language.train(spark, docs, ["▁", "w", "o", "r", "d", "c", "m", "n"], sample_docs=100, sample_words=3)
    assert model.languages == ["de", "en", "fr"] and language.train(spark, docs.limit(0), ["▁"]).languages == []


def test_language_held_out(spark, sf):
    docs = common.table(spark, sf.replace("sf0.001", "sf0.01"), "documents")
    held = F.crc32(F.col("doc_id").cast("string").cast("binary")) % 5 == 0
    model = language.train(spark, docs.where(~held), language.pieces_of(P.path("piece_bpe_32k.model")))
    rows = language.identify(spark, docs.where(held), model).join(docs.select("doc_id", "lang"), "doc_id").collect()
    assert sum(r.lang == r.lang_pred for r in rows) >= 0.97 * len(rows) and all(0 <= r.score <= 1 for r in rows)


def test_language_edges(spark, edges):
    model = language.train(spark, edges.where("doc_id in (6, 7, 10)"), ["▁", "a", "e", "th", "the", "▁the"])
    found = {r.doc_id: (r.lang_pred, r.score) for r in language.identify(spark, edges, model).collect()}
    assert found[0] == found[1] == found[2] == ("und", 0.0)
    assert found[6][0] == "en" and found[6][1] == 1.0


# ---------------------------------------------------------------- decontamination

def brute_matches(docs, items, size=5, least=0.8):
    words = lambda t: [w for w in re.split(r"[\W_]+", (t or "").lower()) if w]
    grams = lambda w, k: [tuple(w[i : i + k]) for i in range(max(1, len(w) - k + 1))]
    out = {}
    for d, text in docs:
        w = words(text)
        for i, item in items:
            iw = words(item)
            if not iw or not w:
                continue
            k = min(size, len(iw))
            b = grams(iw, k)
            for s in range(max(1, len(w) - len(iw) + 1)):
                a = grams(w[s : s + len(iw)], k)
                both = sum(min(a.count(g), b.count(g)) for g in set(a))
                j = both / (len(a) + len(b) - both)
                if j >= least - 1e-12:
                    out[d, i] = max(out.get((d, i), 0), j)
    return out


def brute_windows(docs, items, size=5, least=0.8):
    """For documents and items, the starts of the windows that pass, with their similarity. Items that share too few shingles
    with the whole document can't pass anywhere."""
    words = lambda t: [w for w in re.split(r"[\W_]+", (t or "").lower()) if w]
    grams = lambda w, k: [tuple(w[i : i + k]) for i in range(max(1, len(w) - k + 1))]
    out, wanted = {}, [(i, iw, min(size, len(iw)), Counter(grams(iw, min(size, len(iw))))) for i, t in items if (iw := words(t))]
    for d, text in docs:
        w = words(text)
        every = {k: grams(w, k) for k in {x[2] for x in wanted}} if w else {}
        have = {k: Counter(g) for k, g in every.items()}
        for i, iw, k, b in wanted if w else ():
            if (have[k] & b).total() < least * b.total():
                continue
            for s in range(max(1, len(w) - len(iw) + 1)):
                a = Counter(grams(w[s : s + len(iw)], k))
                both = (a & b).total()
                if both / (a.total() + b.total() - both) >= least - 1e-12:
                    out.setdefault((d, i), {})[s] = both / (a.total() + b.total() - both)
    return out


def test_decontamination(spark):
    rng = random.Random(9)
    items = [(k, prose(rng, n)) for k, n in enumerate((3, 5, 12, 30, 45, 45))] + [(6, None), (7, ""), (8, prose(rng, 30))]
    texts = []
    for k, item in items[:6]:
        texts += [prose(rng, 50) + "\n" + item.upper() + ". " + prose(rng, 20), item, prose(rng, 90)]
    changed = items[4][1].split()
    changed[20] = "changed"
    texts += [" ".join(changed), prose(rng, 10) + " " + " ".join(changed[:20] + changed[21:]) + " " + prose(rng, 10), " ".join(items[5][1].split()[:20]), None, "", items[3][1] + " " + items[3][1], " ".join(items[4][1].split()[:43])]
    rows = list(enumerate(texts))
    docs = spark.createDataFrame(rows, "doc_id long, text string").withColumns({n: F.lit(1) for n in ("id", "item", "w", "h", "k")})
    table = spark.createDataFrame(items, "item_id long, text string").withColumn("item", F.lit("clash"))
    found = {(r.doc_id, r.item_id): r.similarity for r in decontaminate.benchmark_matches(spark, docs, table).collect()}
    expected = brute_matches(rows, items)
    assert found.keys() == expected.keys() and len(found) >= 12
    assert all(found[k] == pytest.approx(expected[k]) for k in found)


def test_decontamination_rows(spark):
    """Repeated rows count once, a null id is a document, windows tie on the first, clashing names are left alone."""
    item = " ".join(f"w{k}" for k in range(20))
    noise = " ".join(f"n{k}" for k in range(30))
    docs = spark.createDataFrame([(1, f"{noise} {item} {noise}"), (1, f"{noise} {item} {noise}"), (None, item.upper()), (3, None), (4, ""), (5, f"{item} {noise} {item}")], "doc_id long, text string")
    docs = docs.withColumns({n: F.lit("clash") for n in ("id", "item", "k", "m", "window", "start", "bits", "w")})
    items = spark.createDataFrame([(7, item, "clash"), (8, "", "clash"), (9, None, "clash")], "item_id long, text string, k string")
    rows = {r.doc_id: r for r in decontaminate.benchmark_matches(spark, docs, items).collect()}
    assert set(rows) == {1, None, 5} and all(r.item_id == 7 and r.similarity == 1.0 and r.bits == 0 for r in rows.values())
    assert (rows[1].first_word, rows[None].first_word, rows[5].first_word) == (30, 0, 0)
    expected = brute_windows([(1, f"{noise} {item} {noise}"), (None, item), (5, f"{item} {noise} {item}")], [(7, item)])
    assert {d: r.n_windows for d, r in rows.items()} == {d: len(w) for (d, _), w in expected.items()}


def test_decontamination_of_reordered_items(spark):
    rng = random.Random(4)
    w = [f"w{k}" for k in range(50)]
    noise = lambda n: [f"n{rng.randrange(10**9)}" for _ in range(n)]
    swapped = noise(60) + w[25:] + w[:25] + noise(60)
    thirds = noise(7) + w[30:] + w[:30] + noise(40)
    texts = [swapped, thirds, noise(30) + w[:10] + w[40:] + noise(30), w[25:] + w[:25], w * 3, noise(9) + w + noise(9), w[:48]]
    rows = [(k, " ".join(t)) for k, t in enumerate(texts)] + [(7, "a b " * 90 + "c " * 30), (None, " ".join(swapped)), (None, "short")]
    items = [(0, " ".join(w)), (1, "a b " * 20 + "c"), (2, " ".join(w[:49]))]
    found = {(r.doc_id, r.item_id): (r.similarity, r.n_windows, r.first_word) for r in decontaminate.benchmark_matches(spark, spark.createDataFrame(rows, "doc_id long, text string"), spark.createDataFrame(items, "item_id long, text string")).collect()}
    expected = brute_matches(rows, items)
    assert found.keys() == expected.keys() and {(0, 0), (1, 0), (3, 0), (None, 0)} <= found.keys()
    assert all(found[k][0] == pytest.approx(expected[k]) for k in found)
    # the window between the alignments, and all windows around a copy: 46 shingles, 41 of them needed
    assert found[0, 0][0] == pytest.approx(42 / 50) and found[0, 0][2] == 60
    assert found[5, 0][1] == 11 and found[5, 0][2] == 9


def test_simhash_counts_bytes_as_bits(spark):
    rng = random.Random(2)
    rows = [(n, [rng.getrandbits(64) - 2**63 for _ in range(n)]) for n in (1, 2, 3, 40, 126, 127, 128, 300)] + [(127, [-1] * 127), (126, [0] * 126)]
    found = spark.createDataFrame(rows, "n int, h array<long>").select("h", decontaminate.simhash("h").alias("f")).collect()
    for r in found:
        want = sum(1 << b for b in range(64) if 2 * sum(x >> b & 1 for x in r.h) > len(r.h))
        assert r.f % 2**64 == want


def test_decontamination_runs_no_python(spark, sf):
    df = decontaminate.benchmark_matches(spark, documents(spark, sf), common.table(spark, sf, "benchmark"))
    plan = df._jdf.queryExecution().executedPlan().toString()
    assert not re.search("Python|Pandas|Arrow|CartesianProduct", plan)


def test_blocks_cover_the_word():
    assert sum(w for _, w in decontaminate.blocks(21)) == 64 and len(decontaminate.blocks(21)) == 21


# ---------------------------------------------------------------- WARC

def test_warc_round_trip(spark, sf):
    rows = [(9001, "u1", "x" * 200), (9000, "u0", "x" * 200), (9002, "u\r\nX: 1", "x" * 200), (9003, "a", "short"), (9004, "b", "short"), (9005, None, None), (9006, "c", ""), (None, "n", "x" * 200), (9007, "d", "é\r\n\r\nWARC/1.1\r\n" * 30), (9008, "e", "z" * 3_000_000)]
    pages = common.table(spark, sf, "pages").unionByName(spark.createDataFrame(rows, "page_id long, url string, html string")).withColumn("digest", F.lit(1))
    index = warc.write_archives(spark, pages, warc.archive_folder(spark))
    found = {r.page_id: r for r in warc.read_records(spark, index).collect()}
    source = {r.page_id: (r.html or "").encode() for r in pages.collect()}
    assert found.keys() == source.keys()
    for i, raw in source.items():
        r = found[i]
        assert (r.payload_bytes, r.payload_digest) == (len(raw), hashlib.sha256(raw).hexdigest())
        assert r.record_type == "revisit" or bytes(r.payload) == raw
    assert {i: found[i].refers_to for i in (9000, 9001, 9002, None)} == {9000: None, 9001: 9000, 9002: 9000, None: 9000}
    assert all(found[i].record_type == "response" for i in (9003, 9004, 9005, 9006))
    some = warc.read_records(spark, index.where("page_id in (9001, 9007)")).collect()
    assert sorted(r.page_id for r in some) == [9001, 9007]


def test_warc_ranges():
    places = [(0, 10), (10, 10), (25, 5), (1 << 22, 100), ((1 << 22) + 100, 1 << 23)]
    assert [r[2] for r in warc.ranges(places)] == [[0, 1, 2], [3], [4]]
    with pytest.raises(ValueError):
        warc.parse(b"nonsense")


def test_archives_are_gzip_members(spark, sf):
    import gzip

    index = warc.write_archives(spark, common.table(spark, sf, "pages").limit(5), warc.archive_folder(spark)).collect()
    fs, path = warc.opened(index[0].archive)
    with fs.open_input_file(path) as f:
        whole = gzip.decompress(f.read())
    assert whole.startswith(b"WARC/1.1\r\n") and whole.count(b"WARC-Record-ID") >= 1


# ---------------------------------------------------------------- licenses

def brute_phrases(text):
    w = re.findall("[^\x00-\x2f\x3a-\x60\x7b-\x7f]+", lower(text))
    hits = [(i, label) for p, label in licenses.PHRASES.items() for i in range(len(w)) if w[i : i + len(p.split())] == p.split()]
    return len(w), len(hits), min((i for i, _ in hits), default=None), max((i for i, _ in hits), default=None), ",".join(sorted({x for _, x in hits}))


def test_license_phrases(spark, sf, edges):
    texts = [r.text for r in documents(spark, sf).collect()] + edge_texts() + ["MIT License MIT license apache license cc by cc by-nc", "gnu general public license" * 3, "éMIT licenseé mit-license", "GNU  General\nPublic, License"]
    s = licenses.Scanner()
    for t in texts:
        r = s.scan(t)
        assert tuple(r[k] for k in ("n_words", "n_base", "first_word", "last_word", "base_labels")) == brute_phrases(t)
        assert set(filter(None, r["base_labels"].split(","))) <= set(filter(None, r["labels"].split(","))) and 0 <= r["score"] <= 1
    assert len(licenses.scan_licenses(edges).collect()) == edges.count()


def test_matching_statistics_are_longest_matches():
    rng = random.Random(5)
    strings = [[rng.randrange(4) for _ in range(n)] for n in (12, 9, 15)] + [[0, 1, 2], [0, 1, 2, 3]]
    a = licenses.Automaton(strings)
    inside = {tuple(s[i:j]) for s in strings for i in range(len(s)) for j in range(i + 1, len(s) + 1)}
    for _ in range(60):
        t = [rng.randrange(5) for _ in range(30)]
        longest = [max((k for k in range(1, i + 2) if tuple(t[i - k + 1 : i + 1]) in inside), default=0) for i in range(len(t))]
        expected = [(i, n) for i, n in enumerate(longest) if n and (i + 1 == len(t) or longest[i + 1] != n + 1)]
        found = list(a.matches(t, 1))
        assert [(i, n) for i, n, _ in found] == expected
        for i, n, v in found:
            assert {(k, e) for k, s in enumerate(strings) for e in range(len(s)) if tuple(s[e - n + 1 : e + 1]) == tuple(t[i - n + 1 : i + 1]) and e - n + 1 >= 0} == set(a.ends[v])


def test_matches_end_for_each_notice_by_itself():
    rng = random.Random(6)
    strings = [[rng.randrange(4) for _ in range(n)] for n in (12, 9, 15)] + [[0, 1, 2], [0, 1, 2, 3], [1, 2]]
    a = licenses.Automaton(strings)
    inside = {tuple(s[i:j]) for s in strings for i in range(len(s)) for j in range(i + 1, len(s) + 1)}
    for _ in range(60):
        t = [rng.randrange(5) for _ in range(30)]
        expected = set()
        for i in range(len(t)):
            n = max((k for k in range(1, i + 2) if tuple(t[i - k + 1 : i + 1]) in inside), default=0)
            for k, s in enumerate(strings):
                for e in range(n - 1, len(s)):
                    if n and s[e - n + 1 : e + 1] == t[i - n + 1 : i + 1] and (i + 1 == len(t) or e + 1 == len(s) or s[e + 1] != t[i + 1]):
                        expected.add((i, n, k, e))
        assert {(i, n, k, e) for i, n, ends in a.ended(t, 1) for k, e in ends} == expected


def test_a_notice_inside_another_is_found():
    s = licenses.Scanner({"short": ["licensed under the x license"], "long": ["licensed under the x license and no other one at all"]})
    assert s.scan("licensed under the x license and that is it")["labels"] == "short"
    assert s.scan("so licensed under the x license and no other one at all")["labels"] == "long,short"


def test_license_chains():
    s = licenses.Scanner()
    for label, notices in licenses.NOTICES.items():
        for n in notices:
            r = s.scan("Something else. " + n + " And more.")
            assert label in r["labels"].split(",") and r["score"] == 1.0
    broken = licenses.NOTICES["mit"][0].replace("to any person", "to QQ any ZZ person").replace("without limitation", "XX")
    assert s.scan(broken)["labels"] == "mit"
    assert s.scan("permission is hereby granted to use the software")["labels"] == ""


def test_bodies_of_licenses_are_one_span():
    scanner = licenses.Scanner()
    for label in ("mit", "bsd", "isc", "zlib", "unlicense", "boost"):
        for body in licenses.NOTICES[label]:
            text = f"Copyright (c) 2001 Some Body.\n\n{body.replace(' the ', '  the' + chr(10) + ' * ')}\n\nint main() {{ return 0; }}"
            found = scanner.scan(text)
            n = len(licenses.words(body))
            assert label in found["labels"].split(",") and {"gpl", "apache"}.isdisjoint(found["labels"].split(","))
            assert any(s["label"] == label and s["last"] - s["first"] + 1 >= 0.95 * n and s["covered"] >= 0.95 for s in found["spans"])
    assert scanner.scan("Permission is granted to nobody. " * 3)["labels"] == ""


def test_license_spans_of_all_copies(spark):
    mit, bsd = licenses.NOTICES["mit"][0], licenses.NOTICES["bsd"][0]
    n, filler = len(licenses.words(mit)), " ".join(f"code{k}" for k in range(30))
    text = f"{mit} {filler} {mit} {mit} {filler} {bsd} {filler} {mit.replace('to any person', 'to QQ person')} {filler} {' '.join(mit.split()[:6])}"
    r = licenses.Scanner().scan(text)
    found = [(s["first"], s["last"]) for s in r["spans"] if s["label"] == "mit"]
    starts = [0, n + 30, 2 * n + 30, 3 * n + 90 + len(licenses.words(bsd))]
    assert found == [(at, at + n - 1) for at in starts] and sum(s["label"] == "bsd" for s in r["spans"]) == 1
    assert r["labels"] == "bsd,mit" and r["score"] == 1.0
    row = licenses.scan_licenses(spark.createDataFrame([(1, text)], "doc_id long, text string")).first()
    assert len(row.spans) == 5


# ---------------------------------------------------------------- HTML

PAGE = """<!DOCTYPE html><html><head><title>t</title><style>p{}</style><script>var a = "</p><p>no";</script></head><body><header>Site</header>
<nav><ul><li><a href="/">Home</a></li></ul></nav><div class="cookie-notice">c</div><!-- <p>no</p> --><div class="ad">buy</div>
<article><h1>T &amp; U</h1><p>One&nbsp; two<p>Three <b>bold</b>   x<br>y<ul><li>a<li>b &lt;tag&gt;</ul><form>f<input></form><div class="comments"><p>bad</p></div><aside>s</aside><p>&#8364; end</p></article>
<footer>&copy;</footer></body></html>"""
TEXT = "T & U\n\nOne two\n\nThree bold x y\n\na\n\nb <tag>\n\n€ end"


def test_html_article():
    assert html_text.main_text(PAGE) == TEXT
    for odd in (None, "", "<", "<p", "<article><p>x", "plain", "<article></article>", "<p>a</article></div></p>b", "<script>", "<!-- open", "<a href='x>y"):
        assert isinstance(html_text.main_text(odd), str)
    assert html_text.main_text("<article><p>x") == "x" and html_text.main_text("plain") == "plain"


def test_html_pages(spark, sf):
    import html

    rows = html_text.extract(spark, common.table(spark, sf, "pages")).collect()
    source = {r.page_id: r.html for r in common.table(spark, sf, "pages").collect()}
    assert len(rows) == len(source)
    for r in rows:
        body = source[r.page_id].partition("<article>")[2].partition("</article>")[0]
        blocks = [" ".join(html.unescape(re.sub("<[^>]*>", "", re.sub("<br>", " ", b))).split()) for b in re.split("</?(?:p|h1)[^>]*>", body)]
        assert r.text == "\n\n".join(b for b in blocks if b) and r.n_chars == len(r.text)


def test_html_rows(spark):
    """Repeated rows give repeated rows, null pages and URLs are no matter, and slots that tie are taken in page order."""
    page = lambda k: f"<html><body><div class='menu'>Menu</div><div class='c'><p>{'story ' * 30}{k} one.</p></div><div class='d'><p>{'story ' * 30}{k} two.</p></div></body></html>"
    rows = [(k, f"http://h.example/{k}", page(k)) for k in range(5)] + [(2, "http://h.example/2", page(2)), (9, None, None), (10, "http://h.example/x", ""), (None, "http://h.example/y", page(7))]
    pages = spark.createDataFrame(rows, "page_id long, url string, html string").withColumns({n: F.lit("clash") for n in ("host", "page", "text", "classes", "token", "n", "salt")})
    found = html_text.extract(spark, pages).collect()
    assert len(found) == len(rows)
    by = {}
    for r in found:
        by.setdefault(r.page_id, set()).add(r.text)
    assert all(len(v) == 1 for v in by.values()) and by[9] == by[10] == {""}
    one, two = (f"{'story ' * 30}2 {x}." for x in ("one", "two"))
    assert by[2] == {f"{one}\n\n{two}"} and all(r.n_chars == len(r.text) for r in found)


def test_html_template_without_article(spark):
    page = lambda k: f'<html><body><div class="top"><span>My site</span></div><div class="wrap"><div class="left"><p>Links {k % 2}</p></div><div class="mid"><h2>Title {k}</h2><p>{"Body text of page number %d. " % k * 20}</p></div></div><div class="end"><p>Imprint</p></div></body></html>'
    rows = [(k, f"https://host.example/{k}", page(k)) for k in range(8)] + [(100, None, None), (101, "odd", page(3))]
    found = {r.page_id: r.text for r in html_text.extract(spark, spark.createDataFrame(rows, "page_id long, url string, html string").withColumn("host", F.lit(1))).collect()}
    for k in range(8):
        assert found[k].startswith(f"Title {k}\n\nBody text") and "Imprint" not in found[k] and "Links" not in found[k]
    assert found[100] == ""


def test_html_slot_goes_before_article_tags(spark):
    cards = '<article class="teaser"><h3>Other</h3><p>Read on</p></article>' * 3
    story = lambda k: "Body text of page number %d. " % k * 20
    pages = {
        "plain": lambda k: f'<html><body><div class="content"><h1>Title {k}</h1><p>{story(k)}</p></div>{cards}</body></html>',
        "main": lambda k: f'<html><body><main><h1>Title {k}</h1><div class="content"><p>{story(k)}</p></div>{cards}</main></body></html>',
        "whole": lambda k: f'<html><body><article><h1>Title {k}</h1><div class="content"><p>{story(k)}</p></div></article><p>Imprint</p></body></html>',
        "named": lambda k: f'<html><body><p>Imprint</p><article class="post-{k}"><h1>Title {k}</h1><p>{story(k)}</p></article></body></html>',
        "mixed": lambda k: f'<html><body><div class="{"one" if k % 2 else "two"}"><h1>Title {k}</h1><p>{story(k) * (1 + k % 2 * 3)}</p></div>{cards}</body></html>',
    }
    rows = [(10 * i + k, f"https://{name}.example/{k}", page(k)) for i, (name, page) in enumerate(pages.items()) for k in range(6)]
    found = {r.page_id: r.text for r in html_text.extract(spark, spark.createDataFrame(rows, "page_id long, url string, html string")).collect()}
    for i, name in enumerate(pages):
        for k in range(6):
            assert found[10 * i + k] == f"Title {k}\n\n{story(k) * (1 + k % 2 * 3 if name == 'mixed' else 1)}".strip(), name


WRAPPED = [
    '<body class="single has-sidebar"><article>{}</article></body>',
    '<body class="sidebar"><article>{}</article></body>',
    '<body><main class="content no-sidebar">{}</main></body>',
    '<body><main class="search">{}</main></body>',
    '<body><div class="ad-free"><article>{}</article></div></body>',
    '<body><article class="related-topics">{}</article></body>',
    '<body><form action="x"><nav>Home</nav><article>{}</article></form></body>',
    '<body><p>Logo</p><form><nav>Home</nav><div class="content">{}</div></form></body>',
    '<body><div class="search"><div class="comments">Bad</div><article>{}</article></div></body>',
    '<body><div class="hidden">{}</div></body>',
]


@pytest.mark.parametrize("around", WRAPPED)
def test_html_wrappers_are_no_clutter(spark, around):
    story = lambda k: f'<div class="article-header"><h1>Title {k}</h1></div><p>{"Body %d. " % k * 30}</p><div class="share-buttons">Bad</div><div class="ad ad-1">Bad</div>'
    want = lambda k: f"Title {k}\n\n{'Body %d. ' % k * 30}".strip()
    assert html_text.main_text(f"<html>{around.format(story(1))}</html>") == want(1)
    rows = [("h", k, f"<html>{around.format(story(k))}</html>") for k in range(4)]
    classes = html_text.templates(spark.createDataFrame(rows, "host string, page long, html string")).first().classes
    assert [html_text.main_text(r[2], classes) for r in rows] == [want(k) for k in range(4)]


def test_html_names_of_clutter():
    for name in ("sidebar", "site-header", "cookie-notice", "comments-area", "ad-1", "ads2", "related-posts", "skip-link", "x sidebar"):
        assert html_text.marked(name, False), name
    for name in ("has-sidebar", "no-sidebar", "ad-free", "article-header", "related-topics", "content-sidebar-wrap", "post", "", "-"):
        assert not html_text.marked(name, False), name


def test_equivalence_classes(spark):
    rows = [("h", k, PAGE.replace("One", f"One {k}")) for k in range(4)]
    found = html_text.templates(spark.createDataFrame(rows, "host string, page long, html string")).collect()
    assert len(found) == 1 and found[0].n_pages == 4
    once = next(c for c in found[0].classes if c.once)
    assert "/html/body/article" in once.tokens and once.tokens.index("/html/body/article") > once.tokens.index("/html/body/nav")
