"""Salted joins, Arrow ranks, grouped loggap, measures by position ranges, late rows of streams."""

import math

import random

import pytest
from pyspark.sql import functions as F

from bisectorder.functions import frames
from bisectorder.operators import codecs, graph, measures, skew
from bisectorder.streaming import incidences as st


@pytest.fixture(scope="module")
def hub(spark):
    """A key with a third of all rows, small keys, null keys and repeated rows."""
    rows = [("hot", i) for i in range(300)] + [(f"k{i % 50}", i) for i in range(500)] + [(None, i) for i in range(90)] + [("hot", 1), ("k1", 1)]
    return spark.createDataFrame(rows, "key string, id long")


def rows_of(df):
    return sorted(map(repr, (tuple(r) for r in df.collect())))


@pytest.mark.parametrize("how", ["inner", "left"])
def test_salted_join_is_the_plain_join(spark, hub, how):
    small = spark.createDataFrame([("hot", 1), ("hot", 2), ("k1", 3), ("none", 4), (None, 5)], "key string, value long")
    assert rows_of(skew.salted_join(hub, small, "key", ["id"], salts=4, share=0.1, how=how).select("key", "id", "value")) == rows_of(hub.join(small, "key", how).select("key", "id", "value"))
    assert rows_of(skew.salted_join(hub.limit(0), small, "key", ["id"], how=how)) == []


def test_only_hot_keys_are_salted_and_the_join_uses_the_salt(spark, hub):
    assert [r["key"] for r in skew.hot_keys(hub, "key", 0.1).collect()] == ["hot"]
    small = spark.createDataFrame([("hot", 1)], "key string, value long")
    plan = skew.salted_join(hub, small.hint("merge"), "key", ["id"], salts=4, share=0.1)._jdf.queryExecution().optimizedPlan().toString()
    assert "__salt" in next(line for line in plan.splitlines() if "Join" in line)


def test_local_rank_numbers_each_partition(spark):
    got = frames.local_rank(spark.range(0, 25_000, 1, 3)).groupBy("part").agg(F.min("rank").alias("a"), F.max("rank").alias("z"), F.count_distinct("rank").alias("n")).collect()
    assert len(got) == 3 and all(r["a"] == 0 and r["z"] == r["n"] - 1 for r in got) and sum(r["n"] for r in got) == 25_000


def test_arrow_numbering_is_dense_also_in_empty_tables(spark):
    rows = spark.createDataFrame([(i, f"u{i % 7}") for i in range(60)], "id long, url string")
    got = frames.densify_by_arrow(rows, [F.col("url"), F.col("id")], "place").collect()
    assert {r["id"]: r["place"] for r in got} == {i: k for k, i in enumerate(sorted(range(60), key=lambda i: (f"u{i % 7}", i)))}
    assert frames.densify_by_arrow(rows.limit(0), [F.col("url")], "place").count() == 0


def test_grouped_loggap(spark):
    lists = {"a": [5, 0, 2], "b": [7], "c": [None]}
    got = spark.createDataFrame([(f, p) for f, ps in lists.items() for p in ps], "f string, pos long").groupBy("f").agg(frames.loggap_udaf("pos").alias("x"))
    got = {r["f"]: r["x"] for r in got.collect()}
    assert got["a"] == pytest.approx((0 + 1 + math.log2(3)) / 3) and got["b"] == 3.0 and got["c"] is None


@pytest.mark.parametrize("chunk", [1, 7, 64, 10**6])
def test_measures_do_not_depend_on_the_ranges_of_positions(spark, chunk):
    lists = {"hub": list(range(0, 400, 3)), "one": [399], "first": [0], "ends": [0, 399], "mixed": [5, 6, 7, 200, 201]}
    g = graph.build_graph(spark.createDataFrame([(p, f) for f, ps in lists.items() for p in ps], "node long, feature string"))
    same = spark.range(400).select(F.col("id").alias("node"), F.col("id").alias("pos"))
    gaps = {f: [b - a for a, b in zip([-1, *ps], ps, strict=False)] for f, ps in lists.items()}
    every = [x for xs in gaps.values() for x in xs]
    got = measures.loggap(g, same, chunk).first()
    assert got["incidences"] == len(every) and got["loggap"] == pytest.approx(sum(map(math.log2, every)) / len(every), abs=1e-6)
    per = {r["feature"]: (r["df"], r["loggap"]) for r in measures.loggap_by(g, same, chunk=chunk).collect()}
    assert per == {f: (len(xs), pytest.approx(sum(map(math.log2, xs)) / len(xs), abs=1e-6)) for f, xs in gaps.items()}
    cost = {"gamma": lambda x: 2 * x.bit_length() - 1, "vbyte": lambda x: 8 * max(1, -(-(x - 1).bit_length() // 7))}
    for codec, bits in cost.items():
        made = graph.gap_sums(g, same, {"gamma": codecs.gamma_bits, "vbyte": codecs.vbyte_bits}[codec], chunk).agg(F.sum("b")).first()[0]
        assert made == sum(map(bits, every))


def test_rows_behind_the_watermark_are_reported(spark, tmp_path):
    """A day's rows, then a row of the day before: it is dropped and counted."""
    for i, hour in enumerate((30, 60, 1)):
        spark.range(1).select((F.lit(hour) + F.col("id")).alias("node"), F.lit(7).cast("long").alias("feature"), F.timestamp_seconds(F.lit(hour * 3600)).alias("ts")).coalesce(1).write.parquet(str(tmp_path / "in" / f"{i}"))
    src = spark.readStream.schema("node long, feature long, ts timestamp").option("maxFilesPerTrigger", 1).option("recursiveFileLookup", "true").parquet(str(tmp_path / "in"))
    q = st.dedup_stream(src).writeStream.format("noop").option("checkpointLocation", str(tmp_path / "state")).trigger(availableNow=True).start()
    q.awaitTermination()
    assert st.late_rows(q) == 1


@pytest.mark.parametrize("block", [1, 3, 4096])
def test_meetings_are_those_of_the_plain_join_and_no_pair_is_shuffled(spark, monkeypatch, block):
    from bisectorder.operators import meetings

    monkeypatch.setattr(meetings, "BLOCK", block)
    monkeypatch.setattr(meetings, "PAIRS", 5)
    rng = random.Random(4)
    rows = [(rng.choice([None, *range(-4, 9)]), rng.choice([None, *range(60)])) for _ in range(150)]
    got = meetings.meetings(spark.createDataFrame(rows, "user_id long, t long"), 4)
    want = {}
    for u, a in rows:
        for v, b in rows:
            if None not in (u, v, a, b) and u < v and abs(a - b) <= 4:
                want[u, v] = want.get((u, v), 0) + 1
    assert sorted(map(tuple, got.collect())) == sorted((*k, n) for k, n in want.items())
    plan = got._jdf.queryExecution().executedPlan().toString()
    assert "Aggregate" not in plan and "Join" not in plan and plan.count("REPARTITION_BY_NUM") <= 2
