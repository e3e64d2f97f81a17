"""How many rows Python is handed at once."""

from loopframe.llm import language
from loopframe.llm.memory import BATCH_ROWS, small_batches
from pyspark.sql import functions as F

ROWS = "spark.sql.execution.arrow.maxRecordsPerBatch"


def largest(frame) -> int:
    def run(batches):
        for batch in batches:
            yield language.pa.RecordBatch.from_pydict({"n": [batch.num_rows]})

    return frame.mapInArrow(run, "n long").agg(F.max("n")).first()[0]


def test_batches_are_small_only_meanwhile(spark):
    frame, before = spark.range(0, 5000, 1, 1), spark.conf.get(ROWS)
    with small_batches(spark, 70):
        assert largest(frame) == 70
    assert spark.conf.get(ROWS) == before and largest(frame) == 5000
    try:
        with small_batches(spark, 70):
            raise KeyError
    except KeyError:
        assert spark.conf.get(ROWS) == before


def test_language_hands_texts_over_in_small_batches(spark, monkeypatch):
    seen, write = {}, language.materialise
    monkeypatch.setattr(language, "materialise", lambda df, label: (seen.update({label: int(spark.conf.get(ROWS))}), write(df, label))[1])
    docs = spark.range(0, 3000, 1, 1).selectExpr("id as doc_id", "if(id % 2 = 0, 'the house and the garden', 'das Haus und der Garten') as text", "if(id % 2 = 0, 'en', 'de') as lang", "'s' as source")
    assert language.keep_identified(docs).count() == 3000
    assert seen["language"] == BATCH_ROWS < 10000 == seen["language-groups"]
