import hashlib

import pytest

from spacejoin.llm import substring_dedup as S

from .helpers import frame, odd_rows, prose, words


def brute(rows, window):
    first = {}
    for i, t in sorted((r for r in rows if r[0] is not None), key=lambda r: r[0]):
        w = words(t)
        for j in range(len(w) - window + 1):
            first.setdefault(tuple(w[j : j + window]), i)
    out = []
    for i, t in rows:
        w = words(t)
        gone = [False] * len(w)
        for j in range(len(w) - window + 1):
            if i is not None and first[tuple(w[j : j + window])] < i:
                gone[j : j + window] = [True] * window
        kept = " ".join(x for x, g in zip(w, gone, strict=True) if not g)
        out.append((i, len(w), sum(gone), hashlib.sha256(kept.encode()).hexdigest()))
    return sorted(out, key=repr)


@pytest.mark.parametrize("batches,fanout", [(1, 4), (3, 2)])
def test_equal_brute_force(spark, batches, fanout):
    rows = odd_rows() + [(50, None)] + [(60 + i, prose(2, 60) + " " + prose(90 + i, 40)) for i in range(6)]
    got = S.substring_duplicates(frame(spark, rows), S.SubstringSpec(batches=batches, fanout=fanout))
    assert sorted((tuple(r) for r in got.collect()), key=repr) == brute(rows, 50)


def test_no_rows_and_same_ids(spark):
    assert S.substring_duplicates(frame(spark, [])).collect() == []
    rows = [(1, prose(1, 80)), (1, prose(1, 80)), (2, prose(1, 80) + " more")]
    assert sorted(r["n_removed"] for r in S.substring_duplicates(frame(spark, rows)).collect()) == [0, 0, 80]


def test_texts_are_cut_and_others_untouched(spark):
    keep = "  spaced   text \n" + prose(5, 10)
    rows = [(1, prose(1, 80)), (2, prose(1, 80) + " the rest"), (3, prose(1, 80)), (4, keep), (5, None), (6, "")]
    docs = spark.createDataFrame([(i, t, len(t or "")) for i, t in rows], "doc_id long, text string, n_chars long")
    got = {r["doc_id"]: (r["text"], r["n_chars"]) for r in S.remove_repeats(docs).collect()}
    assert got[2] == ("the rest", 8) and got[4] == (keep, len(keep)) and 3 not in got
    assert set(got) == {1, 2, 4, 5, 6}


def thue_morse(n):
    """Two words of n letters on which polynomial hashes in an odd base agree."""
    x = "".join("ab"[bin(i).count("1") % 2] for i in range(n))
    return x, x.translate(str.maketrans("ab", "ba"))


@pytest.mark.parametrize("n", [1024, 8192])
def test_words_that_polynomial_hashes_confuse(spark, n):
    x, y = thue_morse(n)
    w = prose(1, 60).split()
    rows = [(1, " ".join([*w[:30], x, *w[30:59]])), (2, " ".join([*w[:30], y, *w[30:59]]))]
    got = S.substring_duplicates(frame(spark, rows)).collect()
    assert [r["n_removed"] for r in got] == [0, 0]


def test_chances_of_the_hash_take_nothing_away(spark, monkeypatch):
    """Leader and member have one window hash (asked for), but other words."""
    import numpy as np
    import pyarrow as pa

    monkeypatch.setattr(S, "ngram_hashes", lambda words, k, seed=0: np.zeros(max(len(words) - k + 1, 0), np.uint64))
    texts = [prose(1, 55), prose(2, 55), prose(1, 51)]
    batch = pa.RecordBatch.from_arrays(
        [pa.array([1, 1, 1]), pa.array([0, 0, 0]), pa.array([0, 1, 1]), pa.array([1, 2, 3]), pa.array(texts), pa.array([None, [0], [0]], pa.list_(pa.int64()))],
        names=["a", "salt", "role", "id", "text", "ws"],
    )
    out = pa.Table.from_batches(list(S._seen_batches(iter([batch]), S.SubstringSpec()))).to_pylist()
    assert [(r["doc_id"], r["lo"], r["hi"]) for r in out] == [(3, 0, 50)]


def test_index_merges_and_compacts(spark, tmp_path):
    from spacejoin.llm.scratch import Scratch

    tmp = Scratch(spark, "test")
    index = S.FingerprintIndex(spark, f"file://{tmp_path}/index", S.SubstringSpec(fanout=2, buckets=3))
    make = lambda *rows: spark.createDataFrame(list(rows), "doc_id long, a long")
    assert index.merge(make((1, 10), (2, 11)), tmp).collect() == []
    assert sorted(map(tuple, index.merge(make((3, 10), (4, 12)), tmp).collect())) == [(1, 10), (3, 10)]
    assert len(index.runs) == 1 and index.sealed == 3
    # another session finds the compacted run and goes on
    index = S.FingerprintIndex.open(spark, f"file://{tmp_path}/index", S.SubstringSpec(fanout=4))
    assert sorted(map(tuple, index.merge(make((5, 12), (6, 13), (7, 13)), tmp).collect())) == [(4, 12), (5, 12), (6, 13), (7, 13)]
    assert sorted(map(tuple, index.merge(make((8, 13), (9, 11)), tmp).collect())) == [(2, 11), (6, 13), (7, 13), (8, 13), (9, 11)]
    plan = index._merged(index.runs[2], index.runs[:2])._jdf.queryExecution().executedPlan().toString()
    assert len(index.runs) == 3 and "SortMergeJoin" in plan and "Exchange" not in plan
    index.forget()


def test_next_batch_of_a_kept_index(spark, tmp_path):
    old = [(i, prose(i, 70)) for i in range(5)]
    new = [(10, prose(1, 70) + " and more"), (11, prose(50, 80)), (12, prose(50, 80))]
    index = S.FingerprintIndex(spark, f"file://{tmp_path}/index")
    S.substring_duplicates(frame(spark, old), index=index).collect()
    index = S.FingerprintIndex.open(spark, f"file://{tmp_path}/index")
    got = S.substring_duplicates(frame(spark, new), index=index, history=frame(spark, old))
    assert sorted((r["doc_id"], r["n_removed"]) for r in got.collect()) == [(10, 70), (11, 0), (12, 80)]
    index.forget()
