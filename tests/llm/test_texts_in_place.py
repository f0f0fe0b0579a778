"""The pipeline's stages move each text through an exchange once, or not at all."""

import random
import string

import psutil
import pyarrow as pa
import pytest
from pyspark.sql import functions as F

from streamcut.llm import exact_dedup, jaccard, mixing, quality
from streamcut.llm.common import lean, without
from streamcut.operators.measures import shuffle_written

SCHEMA = "doc_id long, text string, lang string, source string, n_chars long"


@pytest.fixture
def no_broadcast(spark):
    """As at size, where no table of documents is small enough to travel."""
    was = spark.conf.get("spark.sql.autoBroadcastJoinThreshold")
    spark.conf.set("spark.sql.autoBroadcastJoinThreshold", "-1")
    yield
    spark.conf.set("spark.sql.autoBroadcastJoinThreshold", was)


def _docs(spark, many=400, words=300):
    rng = random.Random(5)
    texts = [" ".join("".join(rng.choices(string.ascii_letters + string.digits, k=9)) for _ in range(words)) for _ in range(many)]
    rows = [(i, t, "en", "abc"[i % 3], len(t)) for i, t in enumerate(texts)]
    return spark.createDataFrame(rows, SCHEMA).repartition(4).localCheckpoint(), sum(map(len, texts))


def _moved(spark, df):
    before = shuffle_written(spark)
    df.write.format("noop").mode("overwrite").save()
    return shuffle_written(spark) - before


def test_exact_copies_go_by_one_exchange(spark, no_broadcast):
    docs, size = _docs(spark)
    assert _moved(spark, exact_dedup.keep_one(docs)) < 1.3 * size


def test_near_copies_leave_texts_in_place(spark, no_broadcast):
    docs, size = _docs(spark)
    again = docs.where("doc_id < 40").withColumn("doc_id", F.col("doc_id") + 1000).withColumn("text", F.concat("text", F.lit(" more")))
    stay = jaccard.keep_one(docs.union(again).localCheckpoint())
    assert _moved(spark, stay) < 0.3 * size
    assert sorted(r["doc_id"] for r in stay.select("doc_id").collect()) == list(range(400))


def test_mixed_copies_leave_texts_in_place(spark, no_broadcast):
    docs, size = _docs(spark)
    before = shuffle_written(spark)
    copied = mixing.copies(docs)
    times = {r["doc_id"]: r["count"] for r in copied.groupBy("doc_id").count().collect()}
    _moved(spark, copied)
    assert shuffle_written(spark) - before < 0.3 * size
    for r in mixing.mix(docs).collect():
        assert times.get(r["doc_id"], 0) == int(r["taken"] / r["size"] + 0.5)


@pytest.mark.parametrize("table_bytes", [exact_dedup.TABLE_BYTES, 2000])
def test_exact_copies_on_odd_rows(spark, table_bytes):
    """Null and repeated ids, null and empty texts, rows equal but for other columns, not ASCII."""
    rows = [(1, "Ab", "en", "x", 1), (2, "aB", None, "x", 2), (2, "AB", "en", "y", None), (2, "AB", "en", "y", None), (None, "ab", "en", "x", 3)]
    rows += [(3, None, "en", "x", 0), (4, "", "en", "x", 0), (None, "only", "en", "x", 4), (None, "ONLY", "de", None, 4)]
    rows += [(5, "Äß", "de", "x", 2), (6, "äß", "de", "x", 2), (7, "äß", "de", "x", 2), (-9, "\x00\n", None, None, None)]
    rows += [(100 + i, f"text {i % 50} " + "w" * 200, "en", "x", i) for i in range(150)]
    docs = spark.createDataFrame(rows, SCHEMA).repartition(3)
    low = lambda t: (t or "").translate(str.maketrans(string.ascii_uppercase, string.ascii_lowercase))
    top = {}
    for r in rows:
        top[low(r[1])] = max(top.get(low(r[1]), -1000), r[0] if r[0] is not None else -1000)
    want = [r for r in rows if (r[0] if r[0] is not None else -1000) == top[low(r[1])]]
    stay = exact_dedup.keep_one(docs, table_bytes=table_bytes)
    assert stay.schema == docs.schema
    key = lambda r: tuple(map(repr, r))
    assert sorted(map(tuple, stay.collect()), key=key) == sorted(want, key=key)
    other = docs.select(F.col("n_chars").alias("text"), F.col("doc_id").cast("string").alias("doc_id"), F.array("lang", "source").alias("a"))
    kept = exact_dedup.keep_one(other, table_bytes=table_bytes)  # a text that is no string, an id that is one, a nested column
    assert kept.schema == other.schema
    assert kept.where("text = 3").count() == 1 and kept.where("text = 1").collect()[0]["a"] == ["en", "x"]


@pytest.mark.parametrize("limit", [2, 1000])
def test_marked_numbers_are_left_out_exactly(spark, limit):
    docs = spark.createDataFrame([(i if i % 7 else None, str(i)) for i in range(-300, 300)], "doc_id long, text string")
    ids = spark.createDataFrame([(i,) for i in range(-300, 300, 3)], "x long")
    got = without(docs, F.col("doc_id"), ids, 200, limit)
    assert got.columns == docs.columns
    assert sorted(int(r["text"]) for r in got.collect()) == [i for i in range(-300, 300) if i % 7 == 0 or i % 3]


@pytest.mark.parametrize("step", ["quality", "exact", "near"])
def test_few_documents_go_to_a_python_task_at_once(spark, step):
    """Batches of 10,000 documents were tens of MB in the JVM and in each worker."""
    name = "spark.sql.execution.arrow.maxRecordsPerBatch"
    was = spark.conf.get(name)

    def counted(batches):
        for batch in batches:
            yield pa.RecordBatch.from_arrays([pa.array([batch.num_rows])], names=["n"])

    docs = spark.range(0, 5000, numPartitions=1).selectExpr("id doc_id", "concat('a text of ', id) text")
    try:
        if step == "quality":
            quality.keep_good(docs, (None, None))
        elif step == "exact":
            exact_dedup.keep_one(docs)
        else:
            jaccard.Join(docs)
        sizes = docs.mapInArrow(counted, "n long").collect()
        assert sum(r["n"] for r in sizes) == 5000 and max(r["n"] for r in sizes) <= 2000
    finally:
        spark.conf.set(name, was)


def test_a_task_gives_back_what_it_freed():
    held = []

    def run(batches):
        blocks = [pa.concat_arrays([pa.array(range(2000))] * 2) for _ in range(4000)]
        held.append(psutil.Process().memory_info().rss)
        del blocks
        yield from batches

    assert list(lean(run)(iter([1, 2]))) == [1, 2]
    assert held[0] - psutil.Process().memory_info().rss > 80 << 20
