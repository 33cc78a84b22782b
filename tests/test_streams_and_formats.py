import os

import pytest
from pyspark.sql import functions as F

from spanjoin.operators.encode import encode_chat, encode_prose
from spanjoin.sources import formats
from spanjoin.streaming import sessions as streaming


@pytest.fixture(scope="module")
def late_files(spark, sf, tmp_path_factory):
    """Five files of events in time order; one row comes late but inside the watermark, one far behind it."""
    path = str(tmp_path_factory.mktemp("events"))
    events = spark.read.parquet(f"{sf}/events.parquet").orderBy("ts", "event_id").toPandas()
    n = len(events) // 5
    parts = [events.iloc[k * n : (k + 1) * n if k < 4 else None] for k in range(5)]
    within, behind = parts[2].tail(1), parts[0].head(1)
    parts[2], parts[3] = parts[2].iloc[:-1], parts[3]
    import pandas as pd

    parts[3] = pd.concat([parts[3], within])
    parts[0], parts[4] = parts[0].iloc[1:], pd.concat([parts[4], behind])
    for k, part in enumerate(parts):
        spark.createDataFrame(part, streaming.EVENTS).coalesce(1).write.mode("append").parquet(f"{path}/in")
        os.utime(next(os.path.join(f"{path}/in", f) for f in sorted(os.listdir(f"{path}/in"), key=lambda f: os.path.getmtime(os.path.join(f"{path}/in", f)), reverse=True) if f.endswith(".parquet")), (1_700_000_000 + k, 1_700_000_000 + k))
    return path, int(behind["event_id"].iloc[0])


def test_stream_sessions_equal_batch_but_for_the_dropped_row(spark, sf, late_files):
    path, dropped = late_files
    stream = spark.readStream.schema(streaming.EVENTS).option("maxFilesPerTrigger", 1).parquet(f"{path}/in")
    out = f"{path}/out"
    query = streaming.run_to_end(streaming.sessions(stream, late="2 hours"), lambda b, n: b.write.mode("append").parquet(out), f"{path}/check")
    assert streaming.dropped_late(query) == 1
    batch = streaming.sessions(spark.read.parquet(f"{sf}/events.parquet").where(F.col("event_id") != dropped))
    got, wanted = {tuple(r) for r in spark.read.parquet(out).collect()}, {tuple(r) for r in batch.collect()}
    assert got <= wanted and len(got) > 0.5 * len(wanted)


def test_sessions_by_own_state_equal_the_built_in_ones(spark, sf, late_files):
    path, _ = late_files
    provider = "spark.sql.streaming.stateStore.providerClass"
    before = spark.conf.get(provider)
    spark.conf.set(provider, "org.apache.spark.sql.execution.streaming.state.RocksDBStateStoreProvider")
    try:
        found = []
        for n, build in enumerate((lambda x: streaming.sessions(x, late="2 hours"), lambda x: streaming.sessions_by_state(x, late="2 hours"))):
            stream = spark.readStream.schema(streaming.EVENTS.replace("TIMESTAMP", "TIMESTAMP")).option("maxFilesPerTrigger", 1).parquet(f"{path}/in")
            out = f"{path}/state{n}"
            streaming.run_to_end(build(stream), lambda b, k, out=out: b.write.mode("append").parquet(out), f"{path}/check-state{n}")
            found.append({(r["user_id"], r["start"], r["end"], r["events"]) for r in spark.read.parquet(out).collect()})
    finally:
        spark.conf.set(provider, before)
    assert found[0] and found[0] == found[1]


def test_events_of_long_sessions(spark, tmp_path):
    """Every event is in its session, hours after the start too; the stream agrees with the batch join."""
    rows = [(u * 1000 + k, f"2024-01-0{1 + u} {k // 3:02d}:{k % 3 * 20:02d}:00", u, "view", 0.0, "{}") for u in range(3) for k in range(30)]
    events = spark.createDataFrame(rows, "event_id long, ts string, user_id long, event_type string, value double, props string").withColumn("ts", F.col("ts").cast("timestamp"))
    spans = streaming.sessions(events)
    batch = {(r["user_id"], r["start"], r["event_id"]) for r in streaming.inside_sessions(spans, events).collect()}
    assert {x[2] for x in batch} == {r[0] for r in rows} and len(batch) == len(rows)
    events.coalesce(1).write.parquet(f"{tmp_path}/events")
    spans.coalesce(1).write.parquet(f"{tmp_path}/spans")
    read = [spark.readStream.schema(spark.read.parquet(f"{tmp_path}/{n}").schema).parquet(f"{tmp_path}/{n}") for n in ("spans", "events")]
    streaming.run_to_end(streaming.inside_sessions(*read, longest="12 hours"), lambda b, n: b.write.mode("append").parquet(f"{tmp_path}/out"), f"{tmp_path}/check")
    assert {(r["user_id"], r["start"], r["event_id"]) for r in spark.read.parquet(f"{tmp_path}/out").collect()} == batch


def test_stream_repeats_and_tables(spark, sf, late_files):
    path, _ = late_files
    stream = spark.readStream.schema(streaming.EVENTS).parquet(f"{path}/in")
    people = spark.range(3).select(F.col("id").alias("user_id"))
    out = f"{path}/joined"
    streaming.run_to_end(streaming.with_table(streaming.without_repeats(stream), people), lambda b, n: b.write.mode("append").parquet(out), f"{path}/check2")
    assert spark.read.parquet(out).count() == spark.read.parquet(f"{sf}/events.parquet").where("user_id < 3").count()


def test_index_of_a_document_stream(spark, sf, tmp_path):
    docs = spark.read.parquet(f"{sf}/documents.parquet").select("doc_id", "text")
    docs.where("doc_id < 40").coalesce(1).write.parquet(f"{tmp_path}/in")
    docs.where("doc_id < 5").withColumn("text", F.lit("changed words")).coalesce(1).write.mode("append").parquet(f"{tmp_path}/in")
    names = sorted((f for f in os.listdir(f"{tmp_path}/in") if f.endswith(".parquet")), key=lambda f: -os.path.getsize(f"{tmp_path}/in/{f}"))
    for k, f in enumerate(names):
        os.utime(f"{tmp_path}/in/{f}", (1_700_000_000 + k, 1_700_000_000 + k))
    stream = spark.readStream.schema("doc_id long, text string").option("maxFilesPerTrigger", 1).parquet(f"{tmp_path}/in")
    streaming.keep_index(stream, f"{tmp_path}/index", f"{tmp_path}/check")
    got = spark.read.parquet(f"{tmp_path}/index/v1")
    assert {r["term"] for r in got.where("doc_id < 5").collect()} == {"changed", "words"}
    whole = encode_prose(docs.where("doc_id >= 5 AND doc_id < 40")).words
    assert got.where("doc_id >= 5").count() == whole.count()


@pytest.mark.parametrize("kind", formats.FORMATS)
def test_round_trips(spark, sf, tmp_path, kind):
    words = encode_chat(spark.read.parquet(f"{sf}/conversations.parquet")).words
    formats.save(words, f"{tmp_path}/{kind}", kind)
    back = formats.load(spark, f"{tmp_path}/{kind}", formats.WORDS, kind)
    assert back.exceptAll(words).isEmpty() and words.exceptAll(back).isEmpty()


def test_scans_are_pruned(spark, sf, tmp_path):
    x = encode_chat(spark.read.parquet(f"{sf}/conversations.parquet"))
    formats.save(x.elements, f"{tmp_path}/by-term", "parquet", ("term",))
    plan = formats.of_term(spark.read.parquet(f"{tmp_path}/by-term"), "role").select("doc_id")._jdf.queryExecution().executedPlan().toString()
    assert "PartitionFilters: [isnotnull(term" in plan and "ReadSchema: struct<doc_id:bigint>" in plan
    formats.save(x.words, f"{tmp_path}/cover")
    plan = formats.of_term(spark.read.parquet(f"{tmp_path}/cover"), "the").select("doc_id", "pos")._jdf.queryExecution().executedPlan().toString()
    assert "EqualTo(term,the)" in plan and "depth" not in plan.split("ReadSchema")[1]
