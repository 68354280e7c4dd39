from pyspark.sql import functions as F

from sketchsim.families import StripeFamily
from sketchsim.functions import sqlfun
from sketchsim.plans.search import exact_knn
from sketchsim.sketching import sketch
from sketchsim.sources import features
from sketchsim.streaming import query_stream, sketch_stream, windowed_vectors


def test_stream_sketches_equal_batch(spark, sf_dir, tmp_path):
    v = features.emb64(spark, sf_dir).limit(50)
    v.write.parquet(str(tmp_path / "in"))
    fam = StripeFamily(64, 64, "s", window=2.4)
    stream = spark.readStream.schema("vec_id bigint, vec array<double>").parquet(str(tmp_path / "in"))
    run = sketch_stream(stream, fam).writeStream.format("parquet").option("path", str(tmp_path / "out")).option("checkpointLocation", str(tmp_path / "c")).trigger(availableNow=True).start()
    run.awaitTermination()
    a = {r.vec_id: r.words for r in spark.read.parquet(str(tmp_path / "out")).collect()}
    b = {r.vec_id: r.words for r in sketch(spark.read.parquet(str(tmp_path / "in")), fam).collect()}
    assert a == b and len(a) == 50


def test_stream_queries(spark, sf_dir, tmp_path):
    v = features.emb64(spark, sf_dir)
    fam = StripeFamily(64, 64, "s", window=2.4)
    q = features.held_queries(v)
    q.write.parquet(str(tmp_path / "q"))
    got = []
    stream = spark.readStream.schema("query_id bigint, vec array<double>").parquet(str(tmp_path / "q"))
    run = query_stream(stream, v, sketch(v, fam, encoding="packed", engine="arrow").select("vec_id", "sketch"), fam, lambda df, _: got.extend(df.collect()), str(tmp_path / "c"), k=3, t=1000, mode="sym")
    run.trigger(availableNow=True).start().awaitTermination()
    exact = {(r.query_id, r.vec_id) for r in exact_knn(v, q, 3).collect()}
    assert {(r.query_id, r.vec_id) for r in got} == exact


def test_stream_windows_equal_batch(spark, sf_dir, tmp_path):
    events = features.table(spark, sf_dir, "events")
    events.write.parquet(str(tmp_path / "e"))
    stream = windowed_vectors(spark.readStream.schema(events.schema).parquet(str(tmp_path / "e")))
    stream.writeStream.format("memory").queryName("w").outputMode("complete").trigger(availableNow=True).start().awaitTermination()
    batch = windowed_vectors(events.withColumn("ts", F.col("ts").cast("timestamp")))
    key = lambda df: {(r.user_id, r.start, round(r.vec[1], 6)) for r in df.collect()}
    assert key(spark.table("w")) == key(batch)


def test_sql_functions_are_inlined(spark):
    sqlfun.register(spark)
    df = spark.sql("SELECT ss_hamming(array(5L), array(3L)) h, ss_weighted_hamming(array(1, 0), array(0, 0), array(0.5D, 1D)) w, ss_l2(array(0D), array(3D)) d")
    assert tuple(df.first()) == (2, 0.5, 3.0)
    assert "ss_" not in df._jdf.queryExecution().optimizedPlan().toString()


def test_entry(spark):
    import __spark_entry__

    out = __spark_entry__.entry(spark)
    assert out.columns == ["query_id", "vec_id", "d", "rk"] and out.count() > 0
    assert set(__spark_entry__.oracle_sql()) <= set(__spark_entry__.queries())


def test_queries_are_listed_without_a_session():
    import subprocess
    import sys
    from pathlib import Path

    code = "import __spark_entry__ as e; assert set(e.oracle_sql()) <= set(e.queries())"
    subprocess.run([sys.executable, "-c", code], check=True, cwd=Path(__file__).resolve().parent.parent, timeout=120)
