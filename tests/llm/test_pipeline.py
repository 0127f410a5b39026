"""The pipeline's stages, and every registered query on the smallest tables."""

import resource

import corpus_pipeline
import pyarrow as pa

from frontier.llm import common, queries


def test_stages_take_effect(spark, sf):
    docs = spark.read.parquet(f"{sf}/documents.parquet")
    labels = {r["doc_id"]: r for r in spark.read.parquet(f"{sf}/labels.parquet").collect()}
    names = [name for name, _ in corpus_pipeline.STAGES]
    assert names == ["toxicity", "quality classifier", "n-gram jaccard join", "secret scan", "packing"]
    now = docs
    kept = {}
    for place, (name, stage) in enumerate(corpus_pipeline.STAGES):
        after = stage(spark, now, sf)
        if place < 4:
            assert after.columns == docs.columns
            kept[name] = {r["doc_id"] for r in after.collect()}
            now = spark.createDataFrame(after.collect(), docs.schema)
    clean = {i for i, r in labels.items() if r["quality"] == 1 and r["toxic"] == 0}
    assert len(clean - kept["toxicity"]) <= 0.05 * len(clean)
    assert len((clean & kept["toxicity"]) - kept["quality classifier"]) <= 0.05 * len(clean)
    assert kept["n-gram jaccard join"] < kept["quality classifier"] and kept["secret scan"] == kept["n-gram jaccard join"]
    packed = after.groupBy("doc_id").sum("length").collect()
    assert {r["doc_id"] for r in packed} == kept["secret scan"]


def test_stages_take_odd_rows_in_sequence(spark, sf):
    """Nulls, empty and long texts, repeated rows, more columns with clashing and
    dotted names; then no rows at all."""
    rows = [(1, None), (None, "a b c d e f g"), (2, ""), (3, " \n\t "), (4, "one two three"), (5, "one two three"), (4, "one two three"), (6, "word " * 30_000)]
    odd = spark.createDataFrame([(i, t, "en", "s", 1, 0.5, "x", 7, "y") for i, t in rows], "doc_id long, text string, lang string, source string, n_chars long, score double, predicted string, row int, `a.b` string")
    for docs in (odd, odd.limit(0)):
        now = docs
        for name, stage in corpus_pipeline.STAGES[:4]:
            after = stage(spark, now, sf)
            assert after.columns == docs.columns, name
            now = spark.createDataFrame(after.collect(), docs.schema)
        packed = corpus_pipeline.STAGES[4][1](spark, now, sf)
        assert packed.select("doc_id", "start").distinct().count() == packed.count() and (now.count() == 0) == (packed.count() == 0)


def test_nothing_is_rejected_without_labels(spark, sf):
    from frontier.llm import quality, toxicity

    docs = spark.createDataFrame([(1, "you idiot"), (2, None)], "doc_id long, text string")
    none = spark.read.parquet(f"{sf}/labels.parquet").limit(0)
    assert toxicity.drop_toxic(docs, none).count() == quality.keep_good(docs, none).count() == 2


def test_registered_names():
    found = queries.queries()
    assert [n for n in range(1, 11) if not any(name.startswith(f"op{n}_") for name in found)] == []


def test_tasks_give_their_memory_back():
    """A worker that lives on holds little of what a task took, whatever lies behind it."""
    behind = []

    def resident():
        return int(open("/proc/self/statm").read().split()[1]) * resource.getpagesize()

    def work(batches):
        own = [bytes(1000) for _ in range(300_000)]
        behind.append(bytes(1000))
        yield from batches
        assert resident() - before > 250_000_000 and own

    before = resident()
    batch = pa.RecordBatch.from_pydict({"x": [1]})
    assert list(common.lean(work)(iter([batch]))) == [batch] and behind
    assert resident() - before < 100_000_000


def test_whole_rows_are_taken_a_few_at_a_time(spark):
    rows = spark.range(2500).selectExpr("id AS doc_id", "cast(id AS string) AS text", "1 AS `a.b`").coalesce(1)

    def decide(texts):
        assert len(texts) <= common.ROWS_AT_ONCE
        return [int(x) % 2 == 0 for x in texts]

    kept = common.kept_rows(rows, decide)
    assert kept.columns == rows.columns and sorted(r[0] for r in kept.collect()) == list(range(0, 2500, 2))
