from pyspark.sql import functions as F

from laxfield.operators.similarity import attr_entropy
from laxfield.streaming import growth as G


def drain(df, mode="append"):
    q = df.writeStream.format("memory").queryName("out").outputMode(mode).trigger(availableNow=True).start()
    q.awaitTermination(120)
    return df.sparkSession.table("out").collect()


def test_growing_counts_equal_the_batch(spark, tmp_path):
    rows = [("s", "t", f"e{k}", "a", f"w{k % 3}", 1) for k in range(30)]
    schema = "source string, etype string, entity_id string, attr string, term string, tf long"
    df = spark.createDataFrame(rows, schema)
    for k in range(3):
        df.filter(F.substring("entity_id", 2, 9).cast("int") % 3 == k).coalesce(1).write.mode("append").parquet(str(tmp_path / "in"))
    stream = spark.readStream.schema(schema).option("maxFilesPerTrigger", 1).parquet(str(tmp_path / "in"))
    G.grow_counts(stream, str(tmp_path / "out"), str(tmp_path / "ck")).awaitTermination(120)
    got = G.entropy_of_counts(spark.read.parquet(str(tmp_path / "out"))).first().h
    assert abs(got - attr_entropy(df).first().h) < 1e-9


def test_windows_and_state_equal_the_batch(spark, sf, tmp_path):
    events = spark.read.parquet(f"{sf}/events.parquet")
    events.coalesce(1).write.parquet(str(tmp_path / "e"))
    stream = spark.readStream.schema(events.schema).parquet(str(tmp_path / "e"))
    whole = {tuple(r) for r in G.windowed(events, "1 hour").collect()}
    assert {tuple(r) for r in drain(G.windowed(stream, "1 hour"), "complete")} == whole
    assert len(drain(G.distinct_events(stream))) == events.select("event_id").distinct().count()
    kinds = {r.user_id: r.n for r in events.groupBy("user_id").agg(F.count_distinct("event_type").alias("n")).collect()}
    got = {}
    for r in drain(G.user_kinds(stream)):
        got[r.user_id] = max(r.n_kinds, got.get(r.user_id, 0))
    assert got == {u: n for u, n in kinds.items() if n >= 3}
