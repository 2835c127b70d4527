import random

import numpy as np
import pytest
from hypothesis import given, settings
from hypothesis import strategies as st

from symrank.functions import sizing
from symrank.kernels import bits, vectors
from symrank.kernels.bits import Bits, Fields, Work, dump, load
from symrank.kernels.shard import WAVELETS, ShardIndex, concatenated, inverse, suffix_order, transform
from symrank.kernels.wavelet import RRR, Wavelet, huffman_codes

OPTIONS = (
    [("plain", {})]
    + [(s, {"width": w, "probe": p, "bounds": b}) for s in ("ef_library", "ef_trimmed") for w in ("q144", "balanced", 3) for p in vectors.PROBES for b in vectors.BOUNDS]
    + [("zs", {"width": w, "sigma": 9}) for w in ("best", "worst_case", "clustered", "runs", 0, 1, 4, 30)]
    + [("pu", {"width": w, "probe": p, "sample": k}) for w in ("qfloor1", 1, 5) for p in vectors.PROBES for k in (None, 3)]
)


def sets():
    rng = np.random.default_rng(1)
    yield from [([], 5), ([0], 1), ([4], 5), (list(range(64)), 64), ([1, 2, 3, 9, 12], 16)]
    for _ in range(8):
        m = int(rng.integers(1, 3000))
        yield np.sort(rng.choice(m, int(rng.integers(0, m + 1)), replace=False)), m
    for _ in range(4):
        s = np.zeros(4096, bool)
        for _ in range(6):
            a = rng.integers(0, 4096)
            s[a : a + rng.integers(1, 200)] = True
        yield np.flatnonzero(s), 4096


@pytest.mark.parametrize("structure,options", OPTIONS)
def test_rank_select_neighbours(structure, options):
    for x, m in sets():
        x, i = np.asarray(x, np.int64), np.arange(m + 1)
        v = vectors.build(structure, x, m, **options)
        v = vectors.restore(structure, load(dump(v.arrays())), **{k: options[k] for k in options if k in ("probe", "bounds")})
        assert (v.rank(i, Work()) == np.searchsorted(x, i)).all()
        if len(x):
            assert (v.select(np.arange(len(x)), Work()) == x).all()
        low, high = vectors.predecessor(v, i[:-1], Work()), vectors.successor(v, i[:-1], Work())
        assert all(p == max(x[x <= k], default=-1) and s == min(x[x >= k], default=-1) for k, p, s in zip(i[:60], low, high))


def test_worked_example():
    x = np.array([1, 2, 3, 9, 12])
    zs = vectors.build("zs", x, 16, width=2)
    assert [int(b) for b in zs.upper.get(np.arange(4))] == [1, 0, 1, 1]
    assert [int(b) for b in zs.lower.get(np.arange(12))] == [0, 1, 1, 1, 0, 1, 0, 0, 1, 0, 0, 0]
    pu = vectors.build("pu", x, 16, width=2)
    assert pu.sizes.get(np.arange(3)).tolist() == [2, 0, 0]
    ef = vectors.build("ef_trimmed", x, 16, width=2)
    assert ef.upper.m == 9 and "".join(map(str, ef.upper.get(np.arange(9)))) == "000110101"
    for v in (zs, pu, ef):
        assert v.rank(np.array([9, 10, 4, 8, 16]), Work()).tolist() == [3, 4, 3, 3, 5]
        assert v.select(np.array([3]), Work())[0] == 9


@settings(max_examples=40, deadline=None)
@given(st.lists(st.integers(0, 5000), unique=True), st.integers(1, 500))
def test_size_formulas(values, extra):
    x = np.sort(np.array(values, np.int64))
    m = int(x[-1]) + extra if len(x) else extra
    ef = vectors.build("ef_trimmed", x, m)
    assert ef.size()[0] == sizing.ef_bits(m, len(x), ef.ell, True)
    zs = vectors.build("zs", x, m)
    filled = vectors.filled_by_width(x, m)
    assert zs.size()[0] == min(sizing.zs_bits(m, e, f) for e, f in enumerate(filled))
    runs = 1 + int((np.diff(x) > 1).sum()) if len(x) else 0
    for e, f in enumerate(filled):
        assert f == len(set((x >> e).tolist())) and f <= min(len(x), 2 * runs + len(x) / 2**e)
        assert e == 0 or 2 * f >= filled[e - 1]
    pu = vectors.build("pu", x, m)
    assert pu.upper.m + (sum(pu.sizes.get(np.arange(pu.sizes.n)) + 1) if len(x) else 0) == len(x) + sizing.buckets(m, pu.ell)


def test_probe_work_is_bounded():
    x = np.sort(np.random.default_rng(0).choice(1 << 16, 5000, replace=False))
    w = Work()
    v = vectors.build("ef_trimmed", x, 1 << 16, width=6, probe="binary")
    v.rank(np.arange(1 << 16), w)
    assert w["compared"] <= (1 << 16) * 7 and w["selects"] <= 1 << 16
    w2 = Work()
    vectors.build("ef_library", x, 1 << 16, width=6).rank(np.arange(1 << 16), w2)
    assert w2["selects"] > 1.9 * w["selects"]


def test_fields_and_bits():
    for ell in (0, 1, 7, 8, 31, 63):
        v = np.random.default_rng(ell).integers(0, 1 << ell, 200)
        assert (Fields.pack(v, ell).get(np.arange(200)) == v).all()
    b = Bits.at([0, 63, 64, 511, 512, 1023], 1024)
    assert b.select(np.arange(6)).tolist() == [0, 63, 64, 511, 512, 1023]


def test_wavelets_and_rrr():
    rng = np.random.default_rng(5)
    for sigma in (1, 2, 5, 40):
        s = rng.integers(0, sigma, 700)
        c, i = rng.integers(0, sigma, 300), rng.integers(0, 701, 300)
        expected = [int((s[:b] == a).sum()) for a, b in zip(c, i)]
        for shape in ("balanced", "huffman"):
            for rrr in (False, True):
                w = Wavelet.build(s, sigma, shape, rrr)
                assert Wavelet.of(load(dump(w.arrays()))).rank(c, i, Work()).tolist() == expected
    x = np.sort(rng.choice(5000, 900, replace=False))
    assert (RRR.at(x, 5000).rank(np.arange(5001)) == np.searchsorted(x, np.arange(5001))).all()
    codes = huffman_codes({0: 5, 1: 1, 2: 1, 3: 1})
    assert len(codes[0]) == 1 and sum(2.0 ** -len(c) for c in codes.values()) == 1.0


TEXTS = ["abab", "ab", "aaaa", "", "abab", "the cat sat on the mat", "éßñ éß", "mississippi"]


def occurrences(p):
    return sum(sum(t.startswith(p, k) for k in range(len(t) - len(p) + 1)) for t in TEXTS) if p else sum(len(t) + 1 for t in TEXTS)


@pytest.mark.parametrize("unit", ["char", "byte"])
@pytest.mark.parametrize("structure,layout", [(s, lay) for s in vectors.STRUCTURES for lay in ("joined", "per_symbol")] + [(s, "joined") for s in WAVELETS])
def test_counts(structure, layout, unit):
    random.seed(2)
    patterns = ["ab", "ba", "abab", "bb", "aa", "", "zz", "é", "ß", "issi", "the ", "\x01", "x" * 50]
    patterns += [t[a : a + 3] for t in TEXTS if len(t) > 4 for a in (0, 1, 2)]
    ix = ShardIndex.load(ShardIndex.build(TEXTS, structure, layout, unit).dump(), structure, layout, unit)
    expected = [occurrences(p) if p or unit == "char" else sum(len(t.encode()) + 1 for t in TEXTS) for p in patterns]
    assert ix.count(patterns).tolist() == expected


def test_token_unit():
    ix = ShardIndex.build(["the cat the dog", "the cat"], "zs", "joined", "token")
    assert ix.count(["the", "the cat", "cat the dog", "dog the", "bird"]).tolist() == [3, 2, 1, 0, 0]


def test_transform_round_trip_and_order():
    codes, alphabet, doc = concatenated(TEXTS, "char")
    s = transform(codes, suffix_order(codes, doc, len(alphabet) + 1))
    back = ["".join(chr(alphabet[c - 1]) for c in t) for t in inverse(s, len(TEXTS))]
    assert back == TEXTS


def test_metamorphic_extension():
    ix = ShardIndex.build(TEXTS, "pu", "per_symbol")
    glyphs = sorted({c for t in TEXTS for c in t})
    for p in ("ab", "the", "i"):
        starts = sum(t.startswith(p) for t in TEXTS)
        assert ix.count([p])[0] == starts + ix.count([c + p for c in glyphs]).sum()


def test_bad_options():
    with pytest.raises(ValueError):
        ShardIndex.build(["a"], "nope")
    with pytest.raises(ValueError):
        ShardIndex.build(["a"], "zs", "nope")
    with pytest.raises(ValueError):
        ShardIndex.build(["a"], "zs", "joined", "nope")


def test_lanes_and_halving():
    rng = np.random.default_rng(8)
    for ell in range(1, 9):
        f = rng.integers(0, 1 << ell, (50, 8))
        w = np.array([sum(int(v) << k * ell for k, v in enumerate(row)) for row in f], np.uint64)
        spread = bits.lanes(w, ell)
        assert (spread.view(np.uint8).reshape(-1, 8) == f).all()
        assert (bits.summed_lanes(spread) == f.sum(1)).all()
        for r in range(1 << ell):
            less = bits.smaller_lanes(spread, np.uint64(r) * bits.BYTES)
            assert (np.bitwise_count(less) == (f < r).sum(1)).all()
    for m in (1, 63, 64, 65, 1000):
        x = np.flatnonzero(rng.random(m) < 0.2)
        assert (bits.ones_of(bits.halved(bits.bits_at(x, m))) == np.unique(x >> 1)).all()


def test_searches_take_the_steps_they_book():
    lower = Fields.pack(np.arange(40), 6)
    lo, hi = np.array([0]), np.array([40])
    for r in (0, 1, 15, 16, 17, 33, 39):
        steps = {}
        for probe in ("linear", "wide", "two_level"):
            work = Work()
            assert vectors.below(lower, lo, hi, np.array([r]), probe, work)[0] == r
            steps[probe] = work["compared"]
        passed = -(-r // 16)
        assert steps["linear"] == min(r + 1, 40) and steps["wide"] == min(r // 8 + 1, 5)
        assert steps["two_level"] <= min(passed + 1, 3) + 2


@pytest.mark.parametrize("structure", [*vectors.STRUCTURES, *WAVELETS])
def test_sizes_are_what_is_stored(structure):
    rng = random.Random(3)
    words = ["".join(rng.choice("etaoinshrdlu") for _ in range(rng.randrange(2, 9))) for _ in range(400)]
    texts = [" ".join(rng.choice(words) for _ in range(400)) for _ in range(60)]
    ix = ShardIndex.build(texts, structure)
    stored, said = 8 * len(ix.dump()), sum(ix.size())
    assert abs(stored - said) <= 0.01 * stored + 12_000


def test_select_of_zeros():
    rng = np.random.default_rng(9)
    for m in (1, 64, 511, 512, 513, 5000):
        x = np.flatnonzero(rng.random(m) < 0.5)
        zeros = np.setdiff1d(np.arange(m), x)
        assert (Bits.at(x, m).select0(np.arange(len(zeros))) == zeros).all()


def peak_per_symbol(structure, texts):
    """Bytes of memory a symbol that a build takes at most."""
    import tracemalloc

    tracemalloc.start()
    ix = ShardIndex.build(texts, structure)
    peak = tracemalloc.get_traced_memory()[1]
    tracemalloc.stop()
    return peak / ix.n


def long_texts():
    rng = random.Random(5)
    words = ["".join(rng.choices("etaoinshrdlu", k=rng.randrange(2, 9))) for _ in range(3000)]
    return [" ".join(rng.choices(words, k=400)) for _ in range(130)]


def test_a_build_takes_few_bytes_a_symbol():
    assert peak_per_symbol("sorted", long_texts()) < 65


@pytest.mark.parametrize("structure", ["plain", "wt_huffman", "wt_rrr"])
def test_bits_are_filled_by_parts(structure):
    assert peak_per_symbol(structure, long_texts()) < 85


def test_plain_bits_are_set_from_the_transform_itself():
    assert peak_per_symbol("plain", long_texts()) < 45


def test_joined_places_by_slices():
    s = np.array([3, 0, 255, 3], np.uint8)
    from symrank.kernels.shard import Joined

    assert len(Joined(s)) == 4 and Joined(s)[1:9].tolist() == [1, 255 * 4 + 2, 3 * 4 + 3]


def test_widths_take_what_the_members_have():
    """Alphabets of tokens make a joined vector of a hundred thousand times the text: no step has a bit for each place."""
    import tracemalloc

    m = 1 << 31
    x = np.unique(np.random.default_rng(5).integers(0, m, 2000))
    tracemalloc.start()
    filled, zs = vectors.filled_by_width(x, m), vectors.build("zs", x, m)
    peak = tracemalloc.get_traced_memory()[1]
    tracemalloc.stop()
    assert peak < 16 << 20  # the vector has 256 MB
    assert filled == [len(np.unique(x >> ell)) for ell in range(len(filled))] and (zs.select(np.arange(len(x)), Work()) == x).all()
    assert vectors.filled_by_width(x[::-1], m) == filled and set(vectors.filled_by_width(x[:0], m)) == {0}


@pytest.mark.parametrize("shape", ["balanced", "huffman"])
def test_trees_of_wide_alphabets_have_no_object_for_a_node(shape):
    """Symbols that do not occur among them; levels of many nodes are parted all at once."""
    import tracemalloc

    rng = np.random.default_rng(6)
    s = (rng.integers(0, 6000, 40_000) * rng.random(40_000)).astype(np.int64)
    c, i = s[rng.integers(0, len(s), 300)], rng.integers(0, len(s) + 1, 300)
    tracemalloc.start()
    tree = Wavelet.build(s, 6001, shape)
    held = tracemalloc.get_traced_memory()[0]
    tracemalloc.stop()
    assert (tree.rank(c, i, Work()) == [np.count_nonzero(s[:b] == a) for a, b in zip(c, i)]).all()
    assert held < 2 << 20 and (Wavelet.of(tree.arrays()).rank(c, i, Work()) == tree.rank(c, i, Work())).all()


def test_ranks_take_two_words_a_block_word():
    """A request holds its block and the block's mask, made once for all requests; fields at the ends of words too."""
    import tracemalloc

    rng = np.random.default_rng(7)
    x = np.unique(rng.integers(0, 1 << 20, 200_000))
    b, i = Bits.at(x, 1 << 20), np.append(rng.integers(0, (1 << 20) + 1, 100_000), [0, 1 << 20])
    tracemalloc.start()
    found = b.rank(i)
    peak = tracemalloc.get_traced_memory()[1]
    tracemalloc.stop()
    assert peak < 160 * len(i) + (1 << 20)
    assert (found == np.searchsorted(x, i)).all() and (b.select(np.arange(len(x))) == x).all()
    full = Bits.at(np.arange(1024), 1024)
    assert (full.rank(np.arange(1025)) == np.arange(1025)).all() and (full.select(np.arange(1024)) == np.arange(1024)).all()
    for ell in (1, 31, 32, 33, 63):
        v = rng.integers(0, 1 << ell, 200)
        assert (Fields.pack(v, ell).get(np.arange(200)) == v).all()
