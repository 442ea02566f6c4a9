from pyspark.sql import functions as F

from worldjoin import relational_queries as rq
from worldjoin.functions.similarity import CLIENT_SIM, CLIENT_T1, CLIENT_T2
from worldjoin.operators import blocking, canopy, synth
from worldjoin.runtime import table
from worldjoin.streaming import ARRIVALS, CanopyStore, finish, source, tumbling

SF = "/root/testdata/sf0.001"


def roles(df):
    return sorted((r.instance_id, r.canopy_id, r.role, r.sim) for r in df.select("instance_id", "canopy_id", "role", "sim").collect())


def test_upkeep_equals_one_build_in_arrival_order(spark):
    rows = table(synth.duplicates(spark, SF, synth.Profile(50, 6, 3)), "clients")
    store = CanopyStore(spark, CLIENT_SIM, CLIENT_T1, CLIENT_T2, blocking.gram_keys)
    for k in range(3):
        store.add(rows.where(F.pmod(F.col("added"), F.lit(3)) == k), k)
    placed = rows.withColumn("place", F.concat(F.lpad(F.pmod(F.col("added"), F.lit(3)).cast("string"), 9, "0"), F.md5(F.concat(F.lit("7:"), F.col("instance_id").cast("string")))))
    edges = table(blocking.edges(rows, blocking.key_pairs(blocking.gram_keys(rows)), CLIENT_SIM, CLIENT_T2), "edges")
    once = canopy.membership(canopy.elect(placed, edges, CLIENT_T1, order="column:place"), edges, CLIENT_T1)
    assert roles(store.members()) == roles(once)


def test_store_goes_on_and_replays(spark):
    rows = table(synth.duplicates(spark, SF, synth.Profile(50, 6, 3)), "clients")
    part = lambda k: rows.where(F.pmod(F.col("added"), F.lit(3)) == k)
    store = CanopyStore(spark, CLIENT_SIM, CLIENT_T1, CLIENT_T2, blocking.gram_keys)
    for k in range(3):
        store.add(part(k), k)
    want = roles(store.members())
    again = CanopyStore(spark, CLIENT_SIM, CLIENT_T1, CLIENT_T2, blocking.gram_keys, store.path)
    again.add(part(2), 2)  # the last batch comes a second time
    assert again._batches() == [0, 1, 2] and roles(again.members()) == want
    again.add(part(0).where("false"), 3)
    assert roles(again.members()) == want


def test_streams_have_several_batches(spark):
    batches = []
    finish(source(spark, SF).select("event_id"), each=lambda df, k: batches.append(df.count()))
    assert len(batches) == ARRIVALS and sum(batches) == spark.read.parquet(f"{SF}/events.parquet").count() and min(batches) > 0


def test_late_rows_are_dropped(spark):
    """Some late rows miss their window; without late rows none does."""
    late, timely = (finish(tumbling(source(spark, SF, late=n).withWatermark("ts", "1 hour"))).agg(F.sum("n")).first()[0] for n in (11, 0))
    assert 0 < late < timely


def test_repeated_rows_count_once(spark):
    n = spark.read.parquet(f"{SF}/events.parquet").count()
    twice = source(spark, SF, repeated=5).select("event_id")
    assert finish(twice).count() > n
    assert rq.Q["stream_dedup"](spark, SF).first().n == n
