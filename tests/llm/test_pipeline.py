import pyarrow as pa
from pyspark.sql import functions as F

from spacejoin.llm import near_dedup, quality, secrets

from .helpers import frame, odd_rows, prose


def test_stages_in_order(spark, small, tmp_path):
    import corpus_pipeline as C

    assert [n for n, _ in C.STAGES] == ["quality_rules", "minhash_near_dedup", "substring_dedup", "secret_scan", "packing"]
    docs = spark.read.parquet(f"{small}/documents.parquet")
    columns = docs.columns
    before = docs
    for k, (name, stage) in enumerate(C.STAGES):
        out = stage(spark, before, small)
        out.write.parquet(str(tmp_path / str(k)))
        out = spark.read.parquet(str(tmp_path / str(k)))
        if name != "packing":
            assert out.columns == columns
            assert out.join(before, "doc_id", "left_anti").isEmpty()
        if name == "quality_rules":
            good = {r["doc_id"] for r in quality.measure(before).filter("kept").collect()}
            assert {r["doc_id"] for r in out.collect()} == good
        if name == "minhash_near_dedup":
            kept = {r["doc_id"] for r in near_dedup.near_duplicates(before).filter("kept").collect()}
            assert {r["doc_id"] for r in out.collect()} == kept
        if name == "secret_scan":
            assert secrets.scan(out).filter("n_assign + n_access + n_hex > 0").isEmpty()
            assert out.count() == before.count()
            assert out.filter("n_chars <> length(text)").isEmpty()
        before = out
    assert {r["doc_id"] for r in before.select("doc_id").distinct().collect()} <= {r["doc_id"] for r in docs.collect()}


def test_clean_documents_pass_unchanged(spark):
    import corpus_pipeline as C

    rows = [(i, prose(i, 60), "en", "s", len(prose(i, 60))) for i in range(5)]
    docs = spark.createDataFrame(rows, "doc_id long, text string, lang string, source string, n_chars long")
    for _, stage in C.STAGES[:4]:
        docs = spark.createDataFrame(stage(spark, docs, "").collect(), docs.schema)
    assert sorted(map(tuple, docs.collect())) == rows


def test_odd_rows_through_every_stage(spark):
    """Null, blank, long and repeated rows, ids with several texts, and columns named like those used inside."""
    import corpus_pipeline as C

    a, b = prose(21, 60), prose(22, 60)
    rows = odd_rows() + [(None, None), (None, base_text()), (30, a), (30, a), (30, b), (31, b), (32, None), (32, "  "), (33, a + " tail end")]
    docs = frame(spark, rows)
    extra = [c for c in docs.columns if c not in ("doc_id", "text")]

    def check(out):
        assert out.schema.names == docs.schema.names
        got = out.collect()
        assert all([r[c] for c in extra] == list(range(len(extra))) for r in got)
        return sorted((r["doc_id"] or 0, r["text"]) for r in got if r["text"]), got

    kept, _ = check(C.quality_rules(spark, docs, ""))
    assert (0, base_text()) in kept and (30, a) in kept and (13, "x " * 400) not in kept
    deduped, got = check(C.minhash_near_dedup(spark, docs, ""))
    assert [r["doc_id"] for r in got].count(None) == 3  # every row without an id stays
    assert [t for i, t in deduped if i == 30] == [min(a, b)] and not [t for i, t in deduped if i in (31, 33)]
    assert sorted(repr(r["text"]) for r in got if r["doc_id"] in (1, 2, 3, 32)) == sorted(map(repr, [None, "", " \n\t ", None, "  "]))
    cut, got = check(C.substring_dedup_stage(spark, docs, ""))
    assert sorted(repr(r["text"]) for r in got if r["doc_id"] in (1, 2, 3, 32)) == sorted(map(repr, [None, "", " \n\t ", None, "  "]))
    assert [t for i, t in cut if i == 30] == [t for t in sorted([a, a, b])] and [t for i, t in cut if i == 33] == ["tail end"]
    assert not [t for i, t in cut if i in (5, 31)] and sum(t == base_text() for i, t in cut if i == 0) == 2
    found, got = check(C.secret_scan(spark, docs, ""))
    assert len(got) == len(rows) and not any("AKIA" in t for _, t in found)
    packed = C.pack_sequences(spark, docs, "")
    assert packed.filter("start = 0").count() == len(rows)


def base_text():
    return dict((i, t) for i, t in odd_rows())[4]


def test_empty_table_through_every_stage(spark):
    import corpus_pipeline as C

    docs = frame(spark, [])
    for name, stage in C.STAGES:
        out = stage(spark, docs, "")
        assert out.collect() == [] and (name == "packing" or out.schema.names == docs.schema.names)


def test_stored_tables_reach_python_in_small_batches(spark):
    """200 texts of 100 kB in one partition: 20 MB, which were one batch."""
    from spacejoin.llm.scratch import BATCH_BYTES, Scratch

    def sizes(batches):
        for b in batches:
            yield pa.RecordBatch.from_arrays([pa.array([b.num_rows]), pa.array([b.nbytes])], names=["rows", "bytes"])

    key = "spark.sql.execution.arrow.maxBytesPerBatch"
    before = spark.conf.get(key)
    texts = spark.range(0, 200, 1, 1).select("id", F.repeat(F.lit("0123456789"), 10_000).alias("text"))
    tables = Scratch(spark, "test-batches")
    seen = tables.save(texts.mapInArrow(sizes, "rows long, bytes long"), "sizes").collect()
    tables.drop()
    assert sum(r.rows for r in seen) == 200
    assert max(r.bytes for r in seen) < 2 * BATCH_BYTES
    assert spark.conf.get(key) == before
