import numpy as np
import pytest

from spacejoin.llm import near_dedup as N
from spacejoin.llm.components import connected_components, local_forest
from spacejoin.llm.scratch import Scratch
from spacejoin.llm.wordhash import string_buffers

from .helpers import frame, odd_rows, prose, words


def sets_of(rows):
    out = {}
    for i, t in rows:
        w = words("".join(c.lower() if "A" <= c <= "Z" else c for c in t or ""))
        out[i] = {tuple(w[k : k + 5]) for k in range(len(w) - 4)} if len(w) >= 5 else ({tuple(w)} if w else set())
    return out


def brute(rows):
    sets = {i: s for i, s in sets_of(rows).items() if i is not None}
    parent = {i: i for i in sets}

    def root(x):
        while parent[x] != x:
            x = parent[x]
        return x

    for a in sets:
        for b in sets:
            if a < b and sets[a] and sets[b]:
                both = len(sets[a] & sets[b])
                if 100 * both >= 75 * (len(sets[a]) + len(sets[b]) - both):
                    x, y = root(a), root(b)
                    parent[max(x, y)] = min(x, y)
    return {i: root(i) for i in sets}, sets


def variants(seed, n, changes, count):
    rng = np.random.default_rng(seed)
    base = prose(seed, n).split()
    out = []
    for _ in range(count):
        w = list(base)
        for at in rng.choice(n, changes, replace=False):
            w[at] = f"v{rng.integers(1e9)}"
        out.append(" ".join(w))
    return out


@pytest.mark.parametrize("block", [256, 4])
def test_components_equal_brute_force(spark, block):
    rows = odd_rows() + [(100 + i, t) for i, t in enumerate(variants(9, 200, 4, 25) + variants(10, 150, 1, 25))]
    want, sets = brute(rows)
    got = N.near_duplicates(frame(spark, rows), N.NearDedupSpec(block=block)).collect()
    assert len(got) == len(rows)
    for r in got:
        if r["doc_id"] is None:
            assert r["component_id"] is None and r["kept"]
            continue
        assert r["component_id"] == want[r["doc_id"]]
        assert r["n_shingles"] == len(sets[r["doc_id"]])
        assert r["kept"] == (r["doc_id"] == r["component_id"])


def test_empty_and_repeated_rows(spark):
    assert N.near_duplicates(frame(spark, [])).collect() == []
    rows = [(1, prose(1, 50)), (1, prose(1, 50)), (2, prose(1, 50))]
    got = sorted((r["doc_id"], r["component_id"]) for r in N.near_duplicates(frame(spark, rows)).collect())
    assert got == [(1, 1), (1, 1), (2, 1)]
    assert [r["doc_id"] for r in N.keep_one_per_group(frame(spark, rows)).collect()] == [1]


@pytest.mark.parametrize("n", [1024, 8192])
def test_words_that_polynomial_hashes_confuse(spark, n):
    x = "".join("ab"[bin(i).count("1") % 2] for i in range(n))
    y = x.translate(str.maketrans("ab", "ba"))
    rows = [(1, f"one two {x} three four"), (2, f"one two {y} three four"), (3, f"ONE two {x}  three four")]
    got = {r["doc_id"]: r["component_id"] for r in N.near_duplicates(frame(spark, rows)).collect()}
    assert got == {1: 1, 2: 2, 3: 1}


def test_links_compare_words_where_hashes_agree(monkeypatch):
    """Numbers of shingles stay exact when every hash is the same at first."""
    import pyarrow as pa

    real, calls = N.mix64, []

    def weak(x):
        calls.append(0)
        return real(x) if len(calls) > 5 else np.zeros_like(x)

    monkeypatch.setattr(N, "mix64", weak)
    data, offs = string_buffers(pa.array(["a b c d e f", "A B C D E g", "a b", "", "a b c d e f a b c d e f"]))
    sets, bounds = N.exact_sets(data, offs, 5)
    assert np.diff(bounds).tolist() == [2, 2, 1, 0, 6]
    assert N.common(sets, bounds, np.array([0, 0, 0]), np.array([1, 4, 2])).tolist() == [1, 2, 0]


def test_ids_with_several_texts(spark):
    a, b, c = prose(1, 60), prose(2, 60), prose(3, 60)
    rows = [(5, a), (5, b), (9, a), (3, b), (11, c), (12, c + " end"), (None, a), (None, b), (7, None), (7, "")]
    got = sorted((r["doc_id"] or 0, r["component_id"] or 0, r["kept"]) for r in N.near_duplicates(frame(spark, rows)).collect())
    assert got == [(0, 0, True)] * 2 + [(3, 3, True), (5, 3, False), (5, 3, False), (7, 7, True), (7, 7, True), (9, 3, False), (11, 11, True), (12, 11, False)]
    left = sorted((r["doc_id"] or 0, r["text"] or "") for r in N.keep_one_per_group(frame(spark, rows)).collect())
    assert left == sorted([(0, a), (0, b), (3, b), (7, ""), (7, ""), (11, c)])


def test_signatures_estimate_similarity():
    import pyarrow as pa

    a, b = variants(3, 400, 10, 2)
    data, offs = string_buffers(pa.array([a, b]))
    sets, bounds, size = N.shingle_sets(data, offs, 5)
    assert size.tolist() == np.diff(bounds).tolist()
    sig = N.superminhash(sets, bounds, 128)
    x, y = set(sets[: bounds[1]].tolist()), set(sets[bounds[1] :].tolist())
    true = len(x & y) / len(x | y)
    assert abs((sig[0] == sig[1]).mean() - true) < 0.15
    # one rank a slot: the rounds of a one-element set are a permutation
    one = N.superminhash(sets[:1], np.array([0, 1]), 128)[0]
    assert sorted((one >> np.uint64(32)).tolist()) == list(range(128))


def test_pair_counts_in_the_first_band_whose_key_it_shares():
    # signature bytes agree everywhere, but by chance in the bands before the third
    spec = N.NearDedupSpec()
    zero, sig = np.zeros(2, np.int64), np.zeros((2, spec.width), np.uint8)
    keys = np.stack([np.arange(spec.bands), np.arange(spec.bands)])
    keys[1, :2] = -1
    found = [len(N.likely_pairs(zero, zero - 1, np.arange(2), zero + 9, sig, zero + band, keys, spec)[0]) for band in range(4)]
    assert found == [0, 0, 1, 0]


def test_union_find_and_star_rounds(spark):
    rng = np.random.default_rng(1)
    u, v = rng.integers(0, 300, 200), rng.integers(0, 300, 200)
    node, top = local_forest(np.append(u, np.arange(400, 440)), np.append(v, np.arange(401, 441)))
    want = dict(zip(node.tolist(), top.tolist(), strict=True))
    edges = spark.createDataFrame([(int(a), int(b)) for a, b in zip(u, v, strict=True)] + [(i, i + 1) for i in range(400, 440)], "u long, v long")
    got = {r["node"]: r["comp"] for r in connected_components(edges.repartition(5), Scratch(spark, "test")).collect()}
    assert all(got[n] == t for n, t in want.items())


def test_last_check_by_pieces_finds_the_same_components(monkeypatch):
    """Cells cut into pieces of any size join the same components, pairs across pieces included."""
    import pyarrow as pa

    spec = N.NearDedupSpec(likely=0)
    texts = variants(5, 120, 1, 6) + variants(6, 120, 1, 6)
    n = len(texts)
    data, offs = string_buffers(pa.array(texts))
    sets, bounds, size = N.shingle_sets(data, offs, spec.words)
    keys = pa.ListArray.from_arrays(pa.array(np.arange(n + 1, dtype=np.int32) * spec.bands), pa.array(np.zeros(n * spec.bands, np.int64)))
    cell = [1] * 4 + [2] * 8
    table = pa.table({
        "cell": pa.array(cell, pa.int64()), "chunk": pa.array([-1] * n, pa.int64()), "band": pa.array([0] * n, pa.int32()),
        "cid": pa.array(range(n), pa.int64()), "comp": pa.array(range(n), pa.int64()), "n": pa.array(size.astype(np.int64)),
        "sig": pa.array([bytes(spec.width)] * n, pa.binary()), "bands": keys, "text": pa.array(texts),
    })
    real = N._Cells._pieces

    def groups(limit):
        monkeypatch.setattr(N._Cells, "_pieces", lambda self: real(self, limit))
        links = N._Cells(table, spec, False).links(spec)
        _, top = local_forest(np.append(links.column(0).to_numpy(), np.arange(n)), np.append(links.column(1).to_numpy(), np.arange(n)))
        return sorted(top.tolist())

    whole = groups(1 << 20)
    assert len(set(whole)) == 3
    assert groups(1) == groups(1500) == groups(4000) == whole
