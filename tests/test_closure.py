import random

import numpy as np
import pytest

from closurelake import algebra as A
from closurelake.model import ClosureOptions as O
from closurelake.operators import contract, direct, forest, iterative, layout, reach
from closurelake.operators.components import component_labels
from closurelake.operators.kernel import close_bits, close_bits_by_rows, close_values, strong_nodes
from closurelake.sources.fixtures import fixture
from closurelake.streaming.incremental import IncrementalClosure

SEVEN = [(1, 4), (2, 6), (3, 1), (3, 2), (4, 3), (5, 7), (6, 5)]


def brute(arcs):
    out = set(arcs)
    while True:
        more = {(a, d) for a, b in out for c, d in arcs if b == c} - out
        if not more:
            return out
        out |= more


def frame(spark, arcs):
    return spark.createDataFrame(arcs, "src long, dst long")


def pairs(df):
    rows = [(r.src, r.dst) for r in df.select("src", "dst").collect()]
    assert len(rows) == len(set(rows))
    return set(rows)


def test_kernels():
    import numpy as np

    rng = random.Random(1)
    for _ in range(60):
        n = rng.randint(1, 14)
        arcs = {(rng.randrange(n), rng.randrange(n)) for _ in range(rng.randint(0, 2 * n))}
        i, j = (np.array([a[k] for a in arcs], np.int64) for k in (0, 1))
        exact = brute(arcs)
        for f in (close_bits, close_bits_by_rows):
            assert set(zip(*(x.tolist() for x in f(n, i, j)), strict=True)) == exact
        w = {a: rng.randint(1, 9) for a in arcs}
        d = {(x, y): w.get((x, y), 10**9) for x in range(n) for y in range(n)}
        for k in range(n):
            for x in range(n):
                for y in range(n):
                    d[x, y] = min(d[x, y], d[x, k] + d[k, y])
        a, b, v, _ = close_values(n, i, j, np.array([float(w[x]) for x in zip(i.tolist(), j.tolist(), strict=True)]), A.SHORTEST)
        assert dict(zip(zip(a.tolist(), b.tolist(), strict=True), v.tolist(), strict=True)) == {k: x for k, x in d.items() if x < 10**9}


METHODS = {
    "column": lambda d: direct.column_block_closure(d, options=O(bounds=[3, 6])),
    "pruned": lambda d: direct.column_block_closure_pruned(d, options=O(bounds=[3, 6])),
    "row": lambda d: direct.row_block_closure(d, options=O(bounds=[3, 6])),
    "row, other second pass": lambda d: direct.row_block_closure(d, options=O(bounds=[3, 6], bounds_pass2=[2, 4, 6])),
    "row, right": lambda d: direct.row_block_closure(d, options=O(bounds=[3, 6], schedule="right")),
    "row, dynamic": lambda d: direct.row_block_closure(d, options=O(bounds=[4], partitioning="dynamic", memory_pairs=8)),
    "column, dynamic": lambda d: direct.column_block_closure(d, options=O(bounds=[4], partitioning="dynamic", memory_pairs=8, on_discard="save")),
    "recursive": lambda d: direct.column_block_closure(d, options=O(bounds=[5], max_kernel_nodes=3)),
    "seminaive": iterative.seminaive_closure,
    "log": iterative.log_closure,
    "squaring": iterative.squaring_closure,
    "naive": iterative.naive_closure,
}


@pytest.mark.parametrize("name", METHODS)
def test_methods(spark, name):
    rng = random.Random(name)
    for arcs in (SEVEN, [(rng.randint(1, 8), rng.randint(1, 8)) for _ in range(12)]):
        assert pairs(METHODS[name](frame(spark, arcs)).pairs) == brute(arcs)


def test_reverse_lists(spark):
    got = direct.column_block_closure_pruned(frame(spark, SEVEN), options=O(bounds=[3, 6], reverse="full"))
    assert pairs(got.reverse()) == {(b, a) for a, b in brute(SEVEN)}
    with pytest.raises(ValueError):
        direct.column_block_closure_pruned(frame(spark, SEVEN), options=O(on_discard="save"))


def test_edge_cases(spark):
    run = lambda arcs: pairs(direct.row_block_closure(frame(spark, arcs), options=O(blocks=2)).pairs)
    assert run([]) == set()
    assert run([(5, 5)]) == {(5, 5)}
    assert run([(1, 2), (2, 1), (1, 2), (None, 3), (4, None)]) == {(1, 1), (1, 2), (2, 1), (2, 2)}


def test_path_values(spark):
    arcs = spark.createDataFrame([(1, 2, 4), (2, 3, 1), (1, 3, 9), (3, 1, 2), (1, 2, 7)], "src long, dst long, val long")
    got = {(r.src, r.dst): r.val for r in direct.column_block_closure(arcs, val="val", options=O(algebra=A.SHORTEST, bounds=[2, 3])).pairs.collect()}
    assert got == {(1, 2): 4, (1, 3): 5, (1, 1): 7, (2, 3): 1, (2, 1): 3, (2, 2): 7, (3, 1): 2, (3, 2): 6, (3, 3): 7}
    with pytest.raises(Exception, match="acyclic"):
        direct.row_block_closure(arcs, val="val", options=O(algebra=A.CRITICAL, blocks=1)).pairs.count()


def test_rounds_do_not_depend_on_path_length(spark):
    chain = frame(spark, [(i, i + 1) for i in range(60)])
    got = direct.row_block_closure(chain, options=O(blocks=3))
    assert got.rounds == 6 and got.pairs.count() == 60 * 61 // 2


def test_components_and_condensation(spark):
    arcs = frame(spark, [(1, 2), (3, 2), (4, 5), (6, 6)])
    assert {(r.node, r.label) for r in reach.components(arcs).collect()} == {(1, 1), (2, 1), (3, 1), (4, 4), (5, 4), (6, 6)}
    rng = random.Random(4)
    raw = [(rng.randrange(12), rng.randrange(12)) for _ in range(16)]
    labels, _, expanded = reach.condensed_closure(frame(spark, raw))
    exact = brute(raw)
    assert pairs(expanded) == exact
    for r in labels.collect():
        assert r.label == min([r.node] + [y for x, y in exact if x == r.node and (y, x) in exact])
    star = component_labels(spark.createDataFrame([(0, i) for i in range(1, 50)] + [(49, 60)], "u long, v long"), "u", "v")
    assert {r.label for r in star.collect()} == {0} and star.count() == 51


def test_selections(spark):
    arcs = frame(spark, SEVEN)
    exact = brute(SEVEN)
    assert pairs(reach.closure_from(arcs, frame(spark, [(2, 0)]))) == {p for p in exact if p[0] == 2}
    assert pairs(reach.closure_to(arcs, frame(spark, [(0, 5)]))) == {p for p in exact if p[1] == 5}
    assert {(r.src, r.dst, r.reachable) for r in reach.reaches(arcs, frame(spark, [(3, 7), (7, 3)])).collect()} == {(3, 7, True), (7, 3, False)}
    assert pairs(reach.closure_hops(arcs, 2)) == set(SEVEN) | {(a, d) for a, b in SEVEN for c, d in SEVEN if b == c}


def test_layout(spark):
    arcs = frame(spark, [(1, 10 * i) for i in range(5)] + [(2, 1)])
    assert {(r.node, r.chunk, tuple(r.list)) for r in layout.chunked_lists(arcs, chunk=3).collect()} == {(1, 0, (0, 10, 20)), (1, 1, (30, 40)), (2, 0, (1,))}
    long = layout.chunked_lists(spark.range(100_001).selectExpr("1L as src", "id as dst"), chunk=None).collect()  # whole, beyond the size of a chunk
    assert [(r.node, r.chunk, r.list == list(range(100_001))) for r in long] == [(1, 0, True)]
    assert {(r.key, r.node) for r in layout.densify(spark.createDataFrame([("b", "a"), ("c", None)], "src string, dst string")).collect()} == {("a", 0), ("b", 1), ("c", 2)}


def test_incremental(spark):
    rng = random.Random(9)
    raw = [(rng.randrange(10), rng.randrange(10)) for _ in range(14)]
    kept = IncrementalClosure(spark)
    for i in range(0, 14, 5):
        kept.add(frame(spark, raw[i : i + 5]))
    assert pairs(kept.pairs) == brute(raw)


def test_stream_sink(spark, tmp_path):
    frame(spark, SEVEN).repartition(3).write.parquet(str(tmp_path / "arcs"))
    kept = IncrementalClosure(spark)
    kept.run(spark.readStream.schema("src long, dst long").option("maxFilesPerTrigger", 1).parquet(str(tmp_path / "arcs"))).awaitTermination(120)
    assert pairs(kept.pairs) == brute(SEVEN)


def test_fixture_sizes(spark, sf):
    assert fixture(spark, sf, "t10").count() == 199 and fixture(spark, sf, "conv").count() == 67


def test_absorb_needs_no_shuffle_of_rows_it_does_not_touch(spark):
    """Rows that point into no closed block are not read again: their block keeps its first version."""
    got = direct.column_block_closure(frame(spark, [(1, 2), (10, 11), (20, 21)]), options=O(bounds=[5, 15]))
    assert [t["event"] for t in got.trace] == ["load", "diagonal", "diagonal", "diagonal"]


def test_graphs_read_every_row(spark, sf):
    from closurelake.queries import QUERIES
    from closurelake.sources.fixtures import FIXTURES

    assert not any("orderkey" in FIXTURES[g] for g in FIXTURES if g != "geo")
    orders = spark.read.parquet(f"{sf}/orders.parquet").select("o_custkey", "o_totalprice").collect()
    arcs = {(r.o_custkey % 230, int(r.o_totalprice) % 230) for r in orders}
    assert pairs(fixture(spark, sf, "u10")) == arcs
    assert QUERIES["closure_u10_rowblock"](spark, sf).first().pairs == len(brute(arcs))


def test_paths_of_every_source(spark, sf, monkeypatch):
    from closurelake import queries

    wanted = []
    monkeypatch.setattr(queries, "expand_paths", lambda pairs, some: wanted.append((pairs.count(), some.count())) or pairs.selectExpr("src", "dst", "array(src, dst) AS path").limit(0))
    queries.QUERIES["paths_w"](spark, sf).count()
    assert wanted[0][0] == wanted[0][1] > 0


def test_dynamic_blocks_of_every_blocked_method(spark):
    """Lists that outgrow memory are shed, whatever the method and what becomes of them, and nothing is lost."""
    rng = random.Random(21)
    raw = [(rng.randint(1, 40), rng.randint(1, 40)) for _ in range(70)]
    exact = brute(raw)
    for method, extra in (
        (direct.column_block_closure, {}), (direct.column_block_closure, {"on_discard": "save"}), (direct.column_block_closure_pruned, {}), (direct.column_block_closure_pruned, {"reverse": "full"}),
        (direct.row_block_closure, {}), (direct.row_block_closure, {"on_discard": "save"}), (direct.row_block_closure, {"schedule": "right"}), (direct.row_block_closure, {"schedule": "right", "on_discard": "save"}),
    ):
        got = method(frame(spark, raw), options=O(partitioning="dynamic", memory_pairs=120, blocks=2, **extra))
        assert pairs(got.pairs) == exact, (method, extra)
        assert sum(t["event"] == "shed" for t in got.trace) >= 2, (method, extra)
        if extra.get("reverse"):
            assert pairs(got.reverse()) == {(b, a) for a, b in exact}


def test_saved_lists_are_not_pushed_again(spark):
    """What a shed block absorbed while it was part of a larger one is marked and not absorbed again."""
    raw = [(i, i + 1) for i in range(1, 20)] + [(20, 1)]
    steps = {}
    for discard in ("forget", "save"):
        got = direct.column_block_closure(frame(spark, raw), options=O(bounds=[], partitioning="dynamic", memory_pairs=250, on_discard=discard))
        assert pairs(got.pairs) == brute(raw)
        steps[discard] = sum(t["event"] == "off-diagonal" for t in got.trace)
    assert steps["save"] < steps["forget"]


ODD_ARCS = {"empty": [], "loop": [(5, 5)], "null and repeated": [(1, 2), (2, 1), (1, 2), (None, 3), (4, None), (2, 7)], "two cycles": [(1, 9), (9, 1), (4, 5), (5, 4), (9, 4), (5, 6)]}


@pytest.mark.parametrize("name", METHODS)
def test_odd_arcs_in_every_method(spark, name):
    for raw in ODD_ARCS.values():
        known = [a for a in raw if None not in a]
        table = spark.createDataFrame([(a, b, 0, "x") for a, b in raw], "src long, dst long, rep int, mid string")  # names that clash
        assert pairs(METHODS[name](table).pairs) == brute(known)


def test_cycles_contract_as_blocks_close(spark):
    """A dense graph meets one list a cycle: what is written stays far below the joined pairs of its nodes."""
    rng = random.Random(2)
    raw = [(i, rng.randint(1, 60)) for i in range(1, 61) for _ in range(6)]
    got = direct.row_block_closure(frame(spark, raw), options=O(bounds=[21, 41]))
    exact = brute(raw)
    assert pairs(got.pairs) == exact and sum(t["rows"] for t in got.trace if t["event"] != "load") < len(exact) / 4
    assert pairs(direct.column_block_closure(frame(spark, raw), options=O(bounds=[21, 41], max_kernel_nodes=8)).pairs) == exact


def test_superseded_versions_are_deleted(spark):
    import os

    from closurelake import runtime

    def folders():
        home = os.path.dirname(runtime.scratch(spark, "x")).removeprefix("file://")
        return set(os.listdir(home)) if os.path.isdir(home) else set()

    for method in (direct.row_block_closure, direct.column_block_closure, direct.column_block_closure_pruned):
        before = folders()
        got = method(frame(spark, [(i, i + 1) for i in range(40)]), options=O(blocks=5))
        rows = [f for f in folders() - before if f.startswith("rows")]
        assert 0 < len(rows) <= 2 * 5  # at most the live version of each block, none of the superseded ones
        assert set(rows) == {os.path.basename(v.path) for v in got.held}
        assert got.pairs.count() == 820
        got.release()
        assert not [f for f in folders() - before if f.startswith("rows")]


def test_values_keep_their_type(spark):
    from decimal import Decimal

    big = 2**60 + 1
    got = direct.row_block_closure(spark.createDataFrame([(1, 2, big), (2, 3, 1), (3, 4, None), (4, 5, 1)], "src long, dst long, val long"), val="val", options=O(algebra=A.SHORTEST, bounds=[3]))
    assert {(r.src, r.dst): r.val for r in got.pairs.collect()} == {(1, 2): big, (2, 3): 1, (1, 3): big + 1, (4, 5): 1}  # an arc without a value is none
    with pytest.raises(Exception, match="64 bits|overflow"):
        direct.row_block_closure(spark.createDataFrame([(1, 2, 2**62), (2, 3, 2**62)], "src long, dst long, val long"), val="val", options=O(algebra=A.SHORTEST, blocks=1)).pairs.collect()
    cents = spark.createDataFrame([(1, 2, Decimal("0.10")), (2, 3, Decimal("0.20"))], "src long, dst long, val decimal(10,2)")
    assert {(r.src, r.dst): r.val for r in direct.row_block_closure(cents, val="val", options=O(algebra=A.SHORTEST, blocks=1)).pairs.collect()}[1, 3] == Decimal("0.30")


@pytest.mark.parametrize("method", [direct.row_block_closure, direct.column_block_closure, direct.column_block_closure_pruned])
def test_ties_repeats_and_nulls_of_values(spark, method):
    raw = [(1, 2, 3), (1, 2, 3), (2, 4, 3), (1, 3, 3), (3, 4, 3), (None, 1, 1), (4, None, 1), (4, 1, None), (4, 4, 0)]
    got = method(spark.createDataFrame(raw, "src long, dst long, val long"), val="val", options=O(algebra=A.SHORTEST, bounds=[2, 4])).pairs
    assert {(r.src, r.dst, r.val) for r in got.collect()} == {(1, 2, 3), (1, 3, 3), (1, 4, 6), (2, 4, 3), (3, 4, 3), (4, 4, 0)}
    assert method(spark.createDataFrame([], "src long, dst long, val long"), val="val", options=O(algebra=A.SHORTEST, blocks=3)).pairs.count() == 0


def test_a_hub_reaches_everything(spark):
    """A root whose list is longer than any block."""
    raw = [(0, i) for i in range(1, 3000)] + [(i, 3000 + i) for i in range(1, 3000)]
    got = direct.row_block_closure(frame(spark, raw), options=O(blocks=4))
    assert got.pairs.where("src = 0").count() == 5998 and got.pairs.count() == 5998 + 2999
    stats = layout.list_stats(got.pairs, hub=1000).first()
    assert (stats.lists, stats.longest, stats.hubs) == (3000, 5998, 1)


def test_dropped_rows_are_counted(spark):
    with pytest.warns(UserWarning, match="2 rows"):
        direct.row_block_closure(frame(spark, [(1, 2), (None, 3), (4, None)]), options=O(blocks=2))


def test_no_local_folder_off_a_local_master(monkeypatch):
    from closurelake import runtime

    class Fake:
        conf = type("C", (), {"get": staticmethod(lambda k, d: None)})
        sparkContext = type("S", (), {"master": "yarn", "applicationId": "a"})

    with pytest.raises(ValueError, match="checkpoint"):
        runtime.checkpoint_root(Fake)


def test_sql_recursion_beyond_sparks_limits(spark):
    """A path of more than 100 levels, two strides and more, and a cycle."""
    chain = [(i, i + 1) for i in range(150)]
    assert pairs(iterative.sql_recursive_closure(spark, frame(spark, chain))) == {(i, j) for i in range(150) for j in range(i + 1, 151)}
    with pytest.raises(ValueError, match="acyclic"):
        iterative.sql_recursive_closure(spark, frame(spark, [(1, 2), (2, 1)]))


def test_large_relations_contract_before_their_blocks(spark, monkeypatch):
    """Cycles across ranges, small components and a rest: the pairs, and their sums without expanded pairs."""
    monkeypatch.setattr(contract, "SOME_ARCS", 12)
    far = 900_000
    arcs = [(far + i, far + (i * 7 + 3) % 30) for i in range(30)] + [(far + i, far + (i + 1) % 30) for i in range(30)] + [(far + 40, far + 2), (far + 3, far + 50), (7, 7), (1, 2), (2, 3)]
    arcs += [(500 + i, 501 + i) for i in range(15)]
    result = direct.row_block_closure(frame(spark, arcs), options=O(max_kernel_nodes=10))
    exact = brute(arcs)
    assert pairs(result.pairs) == exact
    assert result.members.count() == 30 and result.quotient.count() == len(exact) - (900 - 1) - 2 * (30 - 1)  # one row for the cycle's 900 pairs, one into it, one out
    want = (len(exact), sum(a for a, _ in exact), sum(b for _, b in exact), sum((31 * a + b) % 1_000_003 for a, b in exact))
    assert tuple(contract.sums(result.quotient, result.members).first()) == want


def test_contraction_prunes_only_what_several_tasks_search_again(spark, monkeypatch):
    """The first round takes all arcs as they are, and a rest for one task is searched as it is; sums between components of several sizes."""
    monkeypatch.setattr(contract, "SOME_ARCS", 40)
    written, write = [], contract.materialize
    monkeypatch.setattr(contract, "materialize", lambda df, name: written.append(name) or write(df, name))
    far, rng = 999_900, random.Random(3)
    inside = [(far + g * 40 + i, far + g * 40 + (i + d) % size) for g, size in enumerate((12, 30, 5)) for i in range(size) for d in (1, size - 1)]
    arcs = [*inside, (far + 3, far + 40), (far + 81, far + 7), (far + 2, 4), (9, far + 83), (4, 4)]
    rng.shuffle(arcs)
    own, members = contract.contracted(frame(spark, arcs))
    assert "cyclic" not in written and members.count() == 47
    exact = brute(arcs)
    closed = frame(spark, sorted(brute([tuple(r) for r in own.collect()])))
    want = (len(exact), sum(a for a, _ in exact), sum(b for _, b in exact), sum((31 * a + b) % 1_000_003 for a, b in exact))
    assert tuple(contract.sums(closed, members).first()) == want


def test_strong_nodes_with_arcs_both_ways():
    for seed in range(30):
        rng = random.Random(seed)
        arcs = [(rng.randrange(25), rng.randrange(25)) for _ in range(20)]
        arcs += [(b, a) for a, b in arcs[: seed % 12]]
        reach_ = brute(arcs)
        node, least = strong_nodes(25, *(np.array(x, np.int64) for x in zip(*arcs, strict=True)))
        want = {i: min(j for j in range(25) if i == j or ((i, j) in reach_ and (j, i) in reach_)) for i in range(25)}
        assert {i: i for i in range(25)} | dict(zip(node.tolist(), least.tolist(), strict=True)) == want


def test_repeated_and_opposite_arcs_become_fewer(spark, monkeypatch):
    """Tasks make chains of what arcs both ways connect, and the closure stays; rows with a null end are counted as before."""
    rng = random.Random(6)
    both = [(300 * k + i - 500, 300 * k + (i + d) % 300 - 500) for k in range(3) for i in range(300) for d in (-2, -1, 1, 2) if rng.random() < 0.9]
    arcs = [*both * 3, (-400, 0), (0, 350), (700, 701), (701, 701), (-900, -900), (None, 4)]
    data = spark.createDataFrame(rng.sample(arcs, len(arcs)), "src int, dst int")
    monkeypatch.setattr(contract, "SOME_ARCS", 1500)
    got = contract.combined(data.dropna(), 0)
    assert dict(got.dtypes) == {"src": "int", "dst": "int"} and got.count() < len(set(both)) * 0.7
    monkeypatch.setattr(contract, "COMBINED_ARCS", 100)  # tasks hold too little for all of a range
    again = contract.combined(data.dropna(), 0)
    want = direct.row_block_closure(data, options=O(max_kernel_nodes=64))
    for options in (O(max_kernel_nodes=64, combine=True), O(max_kernel_nodes=64, combine=True, schedule="right", blocks=6)):
        with pytest.warns(UserWarning, match="1 rows"):
            result = direct.row_block_closure(data, options=options)
        assert result.members.count() == want.members.count() >= 900
        assert contract.sums(result.quotient, result.members).collect() == contract.sums(want.quotient, want.members).collect()
    assert pairs(direct.column_block_closure(again, options=O(max_kernel_nodes=64)).pairs) == pairs(direct.column_block_closure(got, options=O(max_kernel_nodes=64)).pairs) == pairs(want.pairs)


def test_ranges_from_counts(spark):
    """No more ranges than asked for, whatever the values: negative, at the ends of 64 bits, all the same."""
    for values in ([-7, -1, 0, 1, 5, 6] * 20, [-(1 << 63), (1 << 63) - 1, 0, 1], [3] * 50, [*range(-500, 500)], []):
        bounds = layout.counted_bounds(spark.createDataFrame([(v,) for v in values], "n long"), "n", 10, 8)
        assert bounds == sorted(set(bounds)) and len(bounds) < 8 and all(min(values) < b <= max(values) for b in bounds)
        assert len(set(values)) < 100 or len(bounds) == 7


@pytest.mark.parametrize("n", [1, 2, 40])
def test_strong_nodes(n):
    for seed in range(20):
        rng = random.Random(f"{n}/{seed}")
        arcs = [(rng.randrange(n), rng.randrange(n)) for _ in range(n + n // 3)]
        reach_ = brute(arcs)
        want = {i: min(j for j in range(n) if i == j or ((i, j) in reach_ and (j, i) in reach_)) for i in range(n)}
        node, least = strong_nodes(n, *(np.array(x, np.int64) for x in zip(*arcs, strict=True)))
        got = {i: i for i in range(n)} | dict(zip(node.tolist(), least.tolist(), strict=True))
        assert got == want


def deep_trees():
    """Arcs of trees of both ways in no order, a chain, a tree with a loop, one with a diamond, a cycle with a tail; and what goes to trees."""
    rng = random.Random(5)
    name = rng.sample(range(1, 900_000), 120)
    down = [(name[max(0, i - rng.randint(1, 4))], name[i]) for i in range(1, 40)]
    up = [(name[40 + i], name[40 + max(0, i - rng.randint(1, 9))]) for i in range(1, 30)]
    chain = [(name[70 + i], name[71 + i]) for i in range(9)]
    looped = [(name[81 + i // 2], name[81 + i]) for i in range(1, 8)] + [(name[83], name[83])]
    diamond = [(name[90 + i // 2], name[90 + i]) for i in range(1, 8)] + [(name[93], name[95])]
    cycle = [(name[100 + i], name[100 + (i + 1) % 4]) for i in range(4)] + [(name[101 + i], name[103 + i]) for i in range(6)]
    return down + up + chain + looped + diamond + cycle, set(sum(down + up + chain, ()))


@pytest.mark.parametrize("method", [direct.row_block_closure, direct.column_block_closure, direct.column_block_closure_pruned])
def test_trees_are_closed_apart(spark, method):
    """The pairs, and their sums without listing them, of a relation with trees and others."""
    arcs, nodes = deep_trees()
    result = method(frame(spark, arcs + arcs[:3]), options=O(max_kernel_nodes=7))
    exact = brute(arcs)
    assert {r.node for r in result.trees.collect()} == nodes
    assert pairs(result.pairs) == exact and pairs(result.quotient) >= {(a, b) for a, b in exact if a in nodes}
    of = {(a, b) for a, b in exact if a in nodes}
    got = forest.sums(result.trees).first()
    assert tuple(got)[:4] == (len(of), sum(a for a, _ in of), sum(b for _, b in of), sum((31 * a + b) % 1_000_003 for a, b in of))


def test_squaring_leaves_trees_to_their_tour(spark, monkeypatch):
    arcs, nodes = deep_trees()
    monkeypatch.setattr(iterative, "_kernel_nodes", lambda o: 10)
    result = iterative.squaring_closure(frame(spark, arcs))
    exact = brute(arcs)
    assert {r.node for r in result.trees.collect()} == nodes and pairs(result.pairs) == exact
    assert pairs(result.beside_trees) == {(a, b) for a, b in exact if a not in nodes}


def test_trees_of_text_keys(spark):
    arcs = [(f"n{i // 3}", f"n{i}") for i in range(1, 30)]
    result = direct.row_block_closure(spark.createDataFrame(arcs, "src string, dst string"), options=O(max_kernel_nodes=4))
    assert result.trees.count() == 30 and pairs(result.pairs) == brute(arcs)


def test_tours_and_ranks():
    """Places, sums over the nodes above and ranks by bits, against plain loops."""
    rng = random.Random(3)
    above = np.array([-1, -1] + [rng.randrange(max(0, i - 5), i) for i in range(2, 200)])
    place, stop = forest.tour(above)
    over = lambda v: [] if above[v] < 0 else [int(above[v]), *over(int(above[v]))]
    assert sorted(place.tolist()) == list(range(200))
    for v in range(200):
        assert {u for u in range(200) if place[u] < place[v] < stop[u]} == set(over(v))
    assert forest.above_sums(place, stop, np.arange(200)).tolist() == [v + sum(over(v)) for v in range(200)]
    values, k, t = (np.array([rng.randrange(n) for _ in range(300)]) for n in (64, 301, 64))
    assert forest.at_least(values, k, t, 6).tolist() == [int((values[:a] >= b).sum()) for a, b in zip(k, t, strict=True)]


@pytest.mark.parametrize("algebra", [A.CRITICAL, A.SHORTEST])
def test_values_of_trees(spark, algebra):
    """Integer values that add up follow from sums from the root, whatever the sign; their own sums where none is below 0."""
    rng = random.Random(8)
    arcs = [(900 - i, 900 - i // 2, rng.randint(-4, 9)) for i in range(1, 40)] + [(i // 2, i, rng.randint(0, 9)) for i in range(1, 40)]
    data = spark.createDataFrame(arcs + arcs[:1], "src long, dst long, val int")
    result = direct.row_block_closure(data, val="val", options=O(algebra=algebra, max_kernel_nodes=8))
    assert result.trees.count() == 80 - 2 + 2
    want = {}
    for a, b, v in arcs:
        want[a, b] = v
    while True:
        more = {(a, d): v + w for (a, b), v in want.items() for c, d, w in arcs if b == c and (a, d) not in want}
        if not more:
            break
        want |= more
    rows = result.pairs.collect()
    assert len(rows) == len(want) and {(r.src, r.dst): r.val for r in rows} == want and dict(result.pairs.dtypes)["val"] == "int"
    even = [(a, b, abs(v)) for a, b, v in arcs]
    trees = direct.row_block_closure(spark.createDataFrame(even, "src long, dst long, val int"), val="val", options=O(algebra=algebra, max_kernel_nodes=8))
    rows = trees.pairs.collect()
    got = forest.sums(trees.trees, 31, 7).first()
    assert (got.pairs, got.total, got.most, got.mix) == (len(rows), sum(r.val for r in rows), max(r.val for r in rows), sum((31 * r.src + 7 * r.dst + r.val) % 1_000_003 for r in rows))


def beside_a_cycle():
    """A cycle, sources before it and before a path beside it, and what the cycle leads to; no tree."""
    cycle = [(100 + i, 100 + (i + 1) % 12) for i in range(12)] + [(100 + i, 100 + (i * 5 + 2) % 12) for i in range(12)]
    return cycle + [(i, 100 + i % 12) for i in range(40)] + [(i, 200 + i % 3) for i in range(0, 40, 7)] + [(200, 201), (201, 202), (105, 300), (300, 301), (107, 301), (202, 103)]


@pytest.mark.parametrize("method", [direct.row_block_closure, direct.column_block_closure, direct.column_block_closure_pruned])
def test_many_nodes_before_a_cycle(spark, method):
    """Most nodes lead into one component, and none is in a tree."""
    arcs = beside_a_cycle()
    exact = brute(arcs)
    result = method(frame(spark, arcs + arcs[:5]), options=O(max_kernel_nodes=4))
    assert result.trees is None and pairs(result.pairs) == exact
    want = (len(exact), sum(a for a, _ in exact), sum(b for _, b in exact), sum((31 * a + b) % 1_000_003 for a, b in exact))
    assert tuple(contract.sums(result.quotient, result.members).first()) == want
    result.release()
    only = [(i, 90 + j) for i in range(30) for j in (i % 7, i % 5)]  # no arc leads to a source
    assert pairs(method(frame(spark, only), options=O(max_kernel_nodes=4)).pairs) == set(only)


def test_condensed_closure_with_many_nodes_before_a_cycle(spark):
    arcs = beside_a_cycle()
    exact = brute(arcs)
    labels, closed, expanded = reach.condensed_closure(frame(spark, arcs), options=O(max_kernel_nodes=4))
    label = {n: min([n, *(b for a, b in exact if a == n and (b, n) in exact)]) for n in {n for arc in arcs for n in arc}}
    assert {r.node: r.label for r in labels.collect()} == label
    assert pairs(closed) == {(label[a], label[b]) for a, b in exact} and pairs(expanded) == exact


def test_blocks_around_a_node_of_many_arcs(spark):
    """Bounds by arcs would all be this node, and a block of all others would be closed in blocks again without end."""
    star = [(i, 0) for i in range(20)]
    assert layout.even_bounds(frame(spark, star), 2) == [] and len(layout.spread_bounds(frame(spark, star), 2)) == 1
    valued = spark.createDataFrame([(a, b, a + 1) for a, b in star], "src long, dst long, val long")
    got = direct.row_block_closure(valued, val="val", options=O(algebra=A.SHORTEST, max_kernel_nodes=4))
    assert {(r.src, r.dst, r.val) for r in got.pairs.collect()} == {(a, 0, a + 1) for a, _ in star}


@pytest.mark.parametrize("chunk", [None, 3])
def test_lists_of_trees_are_not_shuffled(spark, monkeypatch, chunk):
    """Lists of trees along and against their arcs come from the places, beside those of all others."""
    monkeypatch.setattr(forest, "LISTED", 64)
    arcs, nodes = deep_trees()
    result = direct.row_block_closure(frame(spark, arcs), options=O(max_kernel_nodes=7))
    want = {}
    for a, b in brute(arcs):
        want.setdefault(a, []).append(b)
    want = {(n, k): sorted(ends)[k * (chunk or len(ends)) : (k + 1) * (chunk or len(ends))] for n, ends in want.items() for k in range(-(-len(ends) // (chunk or len(ends))))}
    rows = result.lists(chunk).collect()
    assert len(rows) == len(want) and {(r.node, r.chunk): r.list for r in rows} == want
    shown = forest.lists(result.trees, chunk)._jdf.queryExecution().executedPlan().toString()
    assert "Aggregate" not in shown and "Window" not in shown
    text = direct.row_block_closure(spark.createDataFrame([(f"n{i // 3}", f"n{i}") for i in range(1, 30)], "src string, dst string"), options=O(max_kernel_nodes=4))
    assert max(len(r.list) for r in text.lists(None).collect() if r.node == "n0") == 29
