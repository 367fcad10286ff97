"""The pipeline's stages, each held against a brute-force reading of its own input."""

from pyspark.sql import functions as F

import corpus_pipeline
from levelset.llm import decontaminate, mixing, simhash, toxicity


def test_stages(spark, sf, tmp_path):
    docs = spark.read.parquet(f"{sf}/documents.parquet")
    columns, before = docs.columns, docs
    for k, (name, stage) in enumerate(corpus_pipeline.STAGES):
        stage(spark, before, sf).write.parquet(str(tmp_path / str(k)))
        after = spark.read.parquet(str(tmp_path / str(k)))
        ids = {r["doc_id"] for r in after.select("doc_id").collect()}
        if k < 4:
            assert after.columns == columns, name
        if k == 0:
            scored = toxicity.toxicity(before, before, spark.read.parquet(f"{sf}/labels.parquet"))
            assert ids == {r["doc_id"] for r in scored.where("predicted = 0").collect()}
        elif k == 1:
            assert ids == {r["component_id"] for r in simhash.near_duplicates(before).collect()}
        elif k == 2:
            hits = decontaminate.contaminated(before, spark.read.parquet(f"{sf}/benchmark.parquet")).select("doc_id").distinct()
            assert ids == {r["doc_id"] for r in before.select("doc_id").subtract(hits).collect()}
        elif k == 3:
            assert after.count() == before.count()
            assert after.where(F.col("text").rlike(r"[A-Za-z0-9._%+-]+@[A-Za-z0-9-]+(\.[A-Za-z0-9-]+)+")).isEmpty()
        else:
            taken = mixing.mix(before).where("taken > 0").select("doc_id", "taken")
            assert after.select("doc_id", "taken").exceptAll(taken).isEmpty() and after.count() == taken.count()
        before = after


def test_run_names_the_same_rows(spark, sf):
    assert corpus_pipeline.run(spark, sf).count() > 0
    assert [name for name, _ in corpus_pipeline.STAGES][0] == "toxicity" and len(corpus_pipeline.STAGES) == 5


ODD = [
    (1, None, "en", "a", 0), (2, "", None, None, None), (3, "   \n\t", "en", "a", 5), (None, "null id has words here", "en", "a", 22), (4, "one two three four five", "en", "b", 23),
    (4, "one two three four five", "en", "b", 23), (5, "word " * 30_000, "en", "a", 150_000), (6, "é ü 漢字 \U0001f600 a@b.co +1 (555) 123-4567", "de", "c", 40),
]
CLASH = {"_key": 1, "fp": 3, "spans": "y", "_text": "z", "_row": 0, "base": "w", "score": 2.0, "component": "v"}


def tables(spark, sf, folder, docs, labelled=True, items=True):
    """A folder of tables: ``docs``, and the given labels and benchmark or empty ones of their columns."""
    docs.write.parquet(f"{folder}/documents.parquet")
    for name, whole in (("labels", labelled), ("benchmark", items)):
        given = spark.read.parquet(f"{sf}/{name}.parquet")
        (given if whole else given.limit(0)).write.parquet(f"{folder}/{name}.parquet")
    return str(folder)


def test_stages_on_awkward_rows(spark, sf, tmp_path):
    """Rows without an id stay, one of equal rows and of wordless texts stays, texts without words are in no mix."""
    given = spark.read.parquet(f"{sf}/documents.parquet")
    odd = spark.createDataFrame(ODD, given.schema).withColumns({c: F.lit(v) for c, v in CLASH.items()})
    folder = tables(spark, sf, tmp_path / "in", odd)
    before = spark.read.parquet(f"{folder}/documents.parquet")
    ids = []
    for k, (name, stage) in enumerate(corpus_pipeline.STAGES):
        stage(spark, before, folder).write.parquet(str(tmp_path / str(k)))
        after = spark.read.parquet(str(tmp_path / str(k)))
        if k < 4:
            assert after.columns == odd.columns, name
        ids.append(sorted(r["doc_id"] or -1 for r in after.select("doc_id").collect()))
        before = after
    assert ids == [[-1, 1, 2, 3, 4, 4, 5, 6], [-1, 1, 4, 5, 6], [-1, 1, 4, 5, 6], [-1, 1, 4, 5, 6], [-1, 4, 5, 6]]
    text = {r["doc_id"]: r["text"] for r in after.collect()}
    assert text[5] == "word " * 30_000 and text[6] == "é ü 漢字 \U0001f600 [EMAIL] [PHONE]"


def test_run_on_awkward_and_empty_tables(spark, sf, tmp_path):
    given = spark.read.parquet(f"{sf}/documents.parquet")
    odd = spark.createDataFrame(ODD, given.schema).withColumns({c: F.lit(v) for c, v in CLASH.items()})
    got = corpus_pipeline.run(spark, tables(spark, sf, tmp_path / "odd", odd, labelled=False, items=False))
    assert sorted(r["doc_id"] or -1 for r in got.collect()) == [-1, 4, 5, 6]
    assert corpus_pipeline.run(spark, tables(spark, sf, tmp_path / "none", given.limit(0))).count() == 0
