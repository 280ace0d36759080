from closurelake.plans import orders

# the printed 7x7 matrices: fixed values
COLUMN_BLOCK = [[1, 3, 24, 25, 26, 40, 41], [2, 4, 27, 28, 29, 42, 43], [5, 6, 15, 18, 21, 44, 45], [7, 8, 16, 19, 22, 46, 47], [9, 10, 17, 20, 23, 48, 49], [11, 12, 30, 31, 32, 36, 38], [13, 14, 33, 34, 35, 37, 39]]
ROW_BLOCK = [[1, 3, 34, 35, 36, 37, 38], [2, 4, 39, 40, 41, 42, 44], [5, 8, 11, 14, 17, 43, 45], [6, 9, 12, 15, 18, 46, 48], [7, 10, 13, 16, 19, 47, 49], [20, 22, 24, 26, 28, 30, 32], [21, 23, 25, 27, 29, 31, 33]]


def test_printed_orders():
    assert orders.matrix(orders.element_order("column_block", 7, [3, 6]), 7) == COLUMN_BLOCK
    assert orders.matrix(orders.element_order("row_block", 7, [3, 6], [2, 4, 6]), 7) == ROW_BLOCK


def test_middle_block_of_the_pruned_method():
    order = [x for x in orders.element_order("column_block_pruned", 7, [3, 6])]
    middle = order[4 + 10 + 10 :][: 9 + 12 + 12]
    assert middle[:9] == [("diagonal", i, j) for j in (3, 4, 5) for i in (3, 4, 5)]
    assert middle[9:21] == [("off-diagonal", i, j) for i in (1, 2, 6, 7) for j in (3, 4, 5)]
    assert middle[21:] == [("predecessors", i, j) for j in (1, 2, 6, 7) for i in (3, 4, 5)]


def test_precedence(spark):
    for method, second in (("column_block", None), ("elementwise_column", None), ("row_block", [2, 4, 6])):
        assert orders.precedence_violations(orders.visit_order(spark, method, 7, [3, 6], second)).count() == 0
    by_rows = [(n, "", i, j) for n, (i, j) in enumerate(((i, j) for i in range(1, 8) for j in range(1, 8)), 1)]
    assert orders.precedence_violations(spark.createDataFrame(by_rows, "step int, phase string, i int, j int")).count() == 91


def test_orders_of_arcs(spark):
    """Over a full matrix they are the orders of its elements; without some arcs, the same without those."""
    full = [(i, j) for i in range(1, 8) for j in range(1, 8)]
    for method in ("column_block", "column_block_pruned", "row_block", "elementwise_column"):
        want = orders.element_order(method, 7, [3, 6], [2, 4, 6])
        for arcs in (full, [(i, j) for i, j in full if (i * j) % 3]):
            got = orders.arc_visits(spark.createDataFrame(arcs, "src long, dst long"), method, [3, 6], [2, 4, 6]).orderBy("step").collect()
            assert [(r.phase, r.i, r.j) for r in got] == [x for x in want if x[1:] in set(arcs)]
