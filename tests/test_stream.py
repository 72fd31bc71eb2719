"""A stream of events answers every closed window as the batch does; late rows change nothing."""

import datetime as dt
import random

from pyspark.sql import functions as F

from meetpoint.operators import index as ix
from meetpoint.sources.networks import from_rows
from meetpoint.streaming import windows as S

EVENTS = "event_id long, user_id long, ts timestamp_ntz"


def test_stream_gives_the_batch_answers(spark, tmp_path):
    rng = random.Random(3)
    net = from_rows(spark, [(i, 10 * (i % 4), 10 * (i // 4)) for i in range(12)], [(i, i + 1, 9 + i) for i in range(11)] + [(0, 4, 7), (3, 11, 20)])
    index = ix.build(net).cache()
    day = dt.datetime(2024, 1, 1)
    rows = [(k, rng.randrange(9), day + dt.timedelta(hours=rng.uniform(0, 72))) for k in range(120)]
    end = [(500, 1, day + dt.timedelta(days=5)), (501, 1, day + dt.timedelta(days=6))]
    late = [(600, 2, day + dt.timedelta(hours=1)), (601, 3, day + dt.timedelta(hours=2))]
    source, got = str(tmp_path / "in"), {}
    spark.createDataFrame(rows, EVENTS).coalesce(1).write.mode("append").parquet(source)

    def sink(answers, number):
        got.update({r.query_id: (r.v, r.sd, r.n_steps) for r in answers.collect()})

    def go():
        events = spark.readStream.schema(EVENTS).parquet(source).withColumn("ts", F.col("ts").cast("timestamp"))
        query = S.stream_answers(S.located(events, net), net, sink, str(tmp_path / "state"), index=index)
        query.processAllAvailable()
        query.stop()

    go()
    spark.createDataFrame(end, EVENTS).coalesce(1).write.mode("append").parquet(source)
    go()
    spark.createDataFrame(late, EVENTS).coalesce(1).write.mode("append").parquet(source)
    go()
    batch = S.answer_windows(spark, S.located(spark.createDataFrame(rows, EVENTS), net), net, "1 day", index=index)
    want = {r.query_id: (r.v, r.sd, r.n_steps) for r in batch.collect()}
    assert len(want) == 3 and {q: got.get(q) for q in want} == want
