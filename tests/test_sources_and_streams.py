"""Sources, sinks, numberings, streaming operators and the engine's cost figures on small tables."""

import random

import pytest
from pyspark.sql import functions as F

from closurelake.functions.lists import merge_sorted_lists
from closurelake.operators import direct, layout, reach
from closurelake.plans import sparkcost
from closurelake.runtime import scratch
from closurelake.sources import arcs as sources
from closurelake.sources import generators
from closurelake.streaming.incremental import IncrementalClosure, count_late, successor_arcs, unique_arcs, windowed_closure
from tests.test_closure import SEVEN, brute, frame, pairs


def test_arcs_from_other_shapes(spark):
    rows = spark.createDataFrame([(1, 2, 5, "u"), (1, 2, 3, "u"), (None, 2, 1, "u"), (2, 3, None, "v")], "a long, b long, w long, k string")
    assert {tuple(r) for r in sources.arcs_from(rows, "a", "b").collect()} == {(1, 2), (2, 3)}
    assert {tuple(r) for r in sources.arcs_from(rows, "a", "b", "w").collect()} == {(1, 2, 3), (2, 3, None)}
    steps = spark.createDataFrame([("x", 1, 10), ("x", 2, 11), ("y", 1, 12), ("x", 3, 13)], "k string, at int, n long")
    assert pairs(sources.arcs_from_sequence(steps, "k", ["at"], "n")) == {(10, 11), (11, 13)}
    tree = spark.createDataFrame([(1, None), (2, 1), (3, 1)], "id long, parent long")
    assert pairs(sources.arcs_from_parent(tree, "id", "parent")) == {(1, 2), (1, 3)}
    assert pairs(sources.arcs_from_parent(tree, "id", "parent", inverted=True)) == {(2, 1), (3, 1)}
    assert pairs(sources.arcs_from_hierarchy([(tree, "parent", "P", "id", "C"), (tree, "id", "C", "id", "L")])) == {("P1", "C2"), ("P1", "C3"), ("C1", "L1"), ("C2", "L2"), ("C3", "L3")}
    lists = spark.createDataFrame([(1, [2, 3, 3]), (2, []), (3, None)], "n long, others array<long>")
    assert pairs(sources.arcs_from_array(lists, "n", "others")) == {(1, 2), (1, 3)}
    two = spark.createDataFrame([(1, "a", 2, "b"), (2, "b", 3, "c")], "x long, y string, z long, t string")
    numbered = layout.densify(sources.arcs_from_composite(two, ["x", "y"], ["z", "t"]))
    assert {(r.key.k0, r.key.k1, r.node) for r in numbered.collect()} == {(1, "a", 0), (2, "b", 1), (3, "c", 2)}


def test_sinks(spark, tmp_path):
    got = direct.row_block_closure(frame(spark, SEVEN)).pairs
    sources.save_closure(got, str(tmp_path / "pairs"), buckets=3)
    assert pairs(sources.load_any(spark, str(tmp_path / "pairs"))) == brute(SEVEN)
    sources.save_lists(got, str(tmp_path / "lists"), chunk=2)
    back = spark.read.parquet(str(tmp_path / "lists"))
    assert {(r.node, x) for r in back.collect() for x in r.list} == brute(SEVEN) and back.agg(F.max(F.size("list"))).first()[0] == 2
    frame(spark, SEVEN).write.csv(str(tmp_path / "csv"))
    assert pairs(sources.load_any(spark, str(tmp_path / "csv"), "csv", "src long, dst long")) == set(SEVEN)


def test_numberings(spark):
    raw = [(1, 2), (2, 3), (1, 4), (4, 3), (3, 9)]
    number = lambda **o: {r.key: r.node for r in layout.densify(frame(spark, raw), **o).collect()}
    assert number() == {1: 0, 2: 1, 3: 2, 4: 3, 9: 4}
    assert sorted(number(order="hash").values()) == list(range(5))
    assert number(order="bfs") == {1: 0, 2: 1, 4: 2, 3: 3, 9: 4}
    topological = number(order="topological")
    assert all(topological[a] < topological[b] for a, b in raw)
    given = spark.createDataFrame([(k, -k) for k in (1, 2, 3, 4, 9)], "key long, place long")
    assert number(order="given", given=given) == {9: 0, 4: 1, 3: 2, 2: 3, 1: 4}
    with pytest.raises(ValueError, match="acyclic"):
        layout.densify(frame(spark, [(1, 2), (2, 1), (0, 1)]), order="topological")


def test_cycles(spark):
    assert reach.has_cycle(direct.row_block_closure(frame(spark, SEVEN)).pairs)
    assert not reach.has_cycle(direct.row_block_closure(frame(spark, [(1, 2), (2, 3)])).pairs)


def test_deletes(spark):
    rng = random.Random(6)
    raw = sorted({(rng.randrange(14), rng.randrange(14)) for _ in range(26)})
    kept = IncrementalClosure(spark)
    kept.add(frame(spark, raw[:15]))
    kept.add(frame(spark, raw[15:]))
    touched = kept.remove(frame(spark, raw[::4] + [(99, 100)]))
    left = [a for i, a in enumerate(raw) if i % 4]
    assert pairs(kept.pairs) == brute(left)
    assert {r.src for r in touched.collect()} >= {a for a, _ in raw[::4]}
    kept.add(frame(spark, raw[::4]))
    assert pairs(kept.pairs) == brute(raw)


def _stream(spark, rows, parts):
    """The rows as a stream whose parts arrive one after the other."""
    path, state = scratch(spark, "arrivals"), scratch(spark, "stream")

    def run(start):
        for part in parts:
            rows.where(part).write.mode("append").parquet(path)
            start(spark.readStream.schema(rows.schema).parquet(path)).option("checkpointLocation", state).trigger(availableNow=True).start().awaitTermination()

    return run


EVENTS = [(1, 10, "2024-01-01 00:00:10"), (2, 20, "2024-01-01 00:00:05"), (1, 11, "2024-01-01 00:00:30"), (1, 12, "2024-01-01 00:00:30"), (2, 21, "2024-01-01 05:00:00"), (1, 13, "2024-01-01 05:00:10"), (1, 9, "2024-01-01 00:00:01")]


def events(spark):
    return spark.createDataFrame(EVENTS, "u long, n long, t string").select("u", "n", F.col("t").cast("timestamp").alias("t"))


def test_successors_keep_state_over_batches(spark):
    got = []
    _stream(spark, events(spark), ["n < 20 and n > 9 and n < 12", "n >= 12 or n = 9"])(lambda s: successor_arcs(s, "u", "t", "n").writeStream.foreachBatch(lambda b, _: got.extend(map(tuple, b.collect()))))
    assert set(got) == {(10, 11, False), (11, 12, False), (12, 13, False), (20, 21, False), (None, 9, True)}


def test_late_rows_do_not_count(spark):
    last = {}
    _stream(spark, events(spark), ["n <> 9", "n = 9"])(lambda s: count_late(s, "t", "10 minutes", "1 hour", []).writeStream.outputMode("update").foreachBatch(lambda b, _: last.update({r.window.start: r.n for r in b.collect()})))
    assert sum(last.values()) == len(EVENTS) - 1


def test_unique_arcs(spark):
    rows = spark.createDataFrame([(1, 2, "2024-01-01 00:00:00", 1), (1, 2, "2024-01-01 00:00:05", 1), (1, 2, "2024-01-01 00:01:00", 2), (3, 4, "2024-01-01 00:01:00", 2)], "src long, dst long, t string, part int").select("src", "dst", F.col("t").cast("timestamp").alias("t"), "part")
    got = []
    _stream(spark, rows, ["part = 1", "part = 2"])(lambda s: unique_arcs(s, "t", "1 day").writeStream.foreachBatch(lambda b, _: got.extend((r.src, r.dst) for r in b.collect())))
    assert sorted(got) == [(1, 2), (3, 4)]


def test_windowed_closure(spark):
    got = {(r.src, r.dst) for r in windowed_closure(events(spark), "u", "t", "n", "1 hour").collect()}
    assert got == {(9, 10), (9, 11), (9, 12), (10, 11), (10, 12), (11, 12)}


def test_merged_lists(spark):
    rows = spark.createDataFrame([(1, [1, 3]), (1, [2, 3]), (2, []), (2, None)], "k long, list array<long>")
    assert {r.k: r.merged for r in rows.groupBy("k").agg(merge_sorted_lists("list").alias("merged")).collect()} == {1: [1, 2, 3], 2: []}


def test_engine_cost(spark):
    (result, cost) = sparkcost.measured(spark, lambda: direct.row_block_closure(frame(spark, SEVEN)).pairs.count())
    assert result == len(brute(SEVEN)) and cost.stages > 3 and cost.output_bytes > 0 and cost.shuffle_write_bytes > 0


def test_generators_as_plans(spark):
    nodes = spark.range(5000).withColumnRenamed("id", "n")
    out = generators.random_arcs(nodes, "n", 5000, 3, 10, law="exponential")
    d = F.abs(F.col("src") - F.col("dst"))
    mean = out.agg(F.avg(F.least(d, 5000 - d))).first()[0]
    assert 9.5 < mean < 11.8 and 2.6 < out.count() / 5000 < 3.1
    turned = generators.random_arcs(nodes, "n", 5000, 3, 10, law="exponential", orient="in")
    assert pairs(turned) == {(b, a) for a, b in pairs(out)}
    tree = generators.tree_arcs(spark, 300, 4)
    arcs = pairs(tree)
    assert sorted(b for _, b in arcs) == list(range(1, len(arcs) + 1)) and {a for a, _ in arcs} == set(range(300)) and all(a < b for a, b in arcs)


def test_routes_by_brute_force(spark):
    """Shortest distances by each blocked method on a small circle, against relaxation until nothing changes."""
    from closurelake.algebra import SHORTEST
    from closurelake.model import ClosureOptions

    rng = random.Random(3)
    raw = {(i, (i + rng.choice([-2, -1, 1, 2, 3])) % 12): rng.randint(1, 9) for i in range(12) for _ in range(3)}
    best = dict(raw)
    while True:
        more = {(a, d): v + w for (a, b), v in best.items() for (c, d), w in raw.items() if b == c and v + w < best.get((a, d), 1 << 60)}
        if not more:
            break
        for k, v in more.items():
            best[k] = min(v, best.get(k, 1 << 60))
    table = spark.createDataFrame([(a, b, v) for (a, b), v in raw.items()], "src long, dst long, val long")
    for method in (direct.row_block_closure, direct.column_block_closure, direct.column_block_closure_pruned):
        got = method(table, val="val", options=ClosureOptions(algebra=SHORTEST, bounds=[4, 8])).pairs
        assert {(r.src, r.dst): r.val for r in got.collect()} == best


def test_gaps_round_to_seconds_as_the_sql_does(spark, tmp_path):
    """Epoch seconds are rounded, halves to even, before they are subtracted."""
    from closurelake.queries import QUERIES

    rows = [(1, 7, "2024-01-01 00:00:00.400000"), (2, 7, "2024-01-01 00:00:09.600000"), (3, 7, "2024-01-01 00:00:12.500000"), (4, 7, "2024-01-01 00:00:13.500000")]
    spark.createDataFrame(rows, "event_id long, user_id long, ts string").withColumn("ts", F.col("ts").cast("timestamp")).write.parquet(str(tmp_path / "events.parquet"))
    got = QUERIES["critical_evnext"](spark, str(tmp_path)).first()
    assert (got.pairs, got.total, got.most) == (6, 10 + 2 + 2 + 12 + 4 + 14, 14)
