from lexassoc.operators import gold
from lexassoc.plans import eval_queries

#: Four trees of different shapes: nodes (tree, node, parent, place, surface, leaf).
SHAPES = (
    (1, 0, None, 0, "abcd", False), (1, 1, 0, 0, "ab", False), (1, 2, 0, 1, "cd", False), (1, 3, 1, 0, "a", True), (1, 4, 1, 1, "b", True), (1, 5, 2, 0, "c", True), (1, 6, 2, 1, "d", True),
    (2, 0, None, 0, "efgh", False), (2, 1, 0, 0, "e", True), (2, 2, 0, 1, "f", True), (2, 3, 0, 2, "g", True), (2, 4, 0, 3, "h", True),
    (3, 0, None, 0, "ijklm", False), (3, 1, 0, 0, "ijk", True), (3, 2, 0, 1, "lm", False), (3, 3, 2, 0, "l", True), (3, 4, 2, 1, "m", True),
    (4, 0, None, 0, "nop", False), (4, 1, 0, 0, "no", False), (4, 2, 0, 1, "p", True), (4, 3, 1, 0, "n", True), (4, 4, 1, 1, "o", True),
)


def test_four_trees_give_four_shallow_and_eight_deep_units(spark):
    nodes = spark.createDataFrame(SHAPES, "tree_id long, node_id int, parent_id int, ord int, surface string, is_leaf boolean")
    assert {r[0] for r in gold.shallow(nodes).collect()} == {"abcd", "efgh", "ijklm", "nop"}
    assert {r[0] for r in gold.deep(nodes).collect()} == {"abcd", "efgh", "ijklm", "nop", "ab", "cd", "lm", "no"}


def test_the_example_reads_a_given_table(spark):
    got = eval_queries.gold_worked_example(spark, "/root/testdata/sf0.001")
    assert any(f.endswith("part.parquet") for f in got.inputFiles())


def test_name_trees(spark):
    nodes = gold.name_trees(spark.createDataFrame([("hot a  bolt",), ("ring",)], "name string"))
    assert {r[0] for r in gold.deep(nodes).collect()} == {"hot a  bolt", "hot", "bolt", "ring"}
    assert nodes.select("tree_id", "node_id").distinct().count() == nodes.count() == 1 + 3 + 3 + 4 + 1 + 1 + 4
