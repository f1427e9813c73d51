"""Brackets from SQL: views and functions over a tree, and a table function that answers from the top of a tree."""

from __future__ import annotations

from dataclasses import replace

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from bracket.operators.refine import trace
from bracket.operators.summary import aggregate
from bracket.operators.tree import SummaryTree
from bracket.plans.boxes import box_from_predicate, boxes_of
from bracket.session import ship

#: Nodes that a table function may carry.
TOP_NODES = 20_000


def pin_top(tree: SummaryTree, max_level: int) -> SummaryTree:
    """The tree with its upper levels cached; lower levels are read as before."""
    top, rest = tree.nodes.where(F.col("level") <= max_level).cache(), tree.nodes.where(F.col("level") > max_level)
    return replace(tree, nodes=top.unionByName(rest))


def range_bracket(tree: SummaryTree, agg: str, predicate: str) -> DataFrame:
    """All brackets of a predicate over dimension names and codes. Several disjoint boxes add up, which counts and sums allow."""
    boxes = box_from_predicate(tree.spec, predicate)
    if len(boxes) != 1 and agg not in ("count", "sum"):
        raise ValueError("only counts and sums add up over several boxes")
    got = trace(tree, boxes_of(tree.cells.sparkSession, tree.spec, boxes), aggregate(agg))
    if len(boxes) == 1:
        return got.drop("qid")
    total = [F.sum(c).alias(c) for c in ("lower", "estimate", "upper")]
    return got.groupBy("round").agg(*total, F.min("may_be_empty").alias("may_be_empty"), F.min("is_exact").alias("is_exact"), F.sum("nodes_seen").alias("nodes_seen"))


def register_functions(spark: SparkSession, tree: SummaryTree, name: str) -> None:
    """SQL functions <name>_prefix(z, level) and the views <name>_nodes and <name>_cells."""
    spec = tree.spec
    if spec.wide:
        raise ValueError("text keys have substring() for this")
    shifts = ", ".join(str(spec.key_shift(k)) for k in range(spec.levels + 1))
    spark.sql(f"CREATE OR REPLACE TEMPORARY FUNCTION {name}_prefix(z BIGINT, level INT) RETURNS BIGINT RETURN shiftright(z, element_at(array({shifts}), level + 1))")
    tree.nodes.createOrReplaceTempView(f"{name}_nodes")
    tree.cells.createOrReplaceTempView(f"{name}_cells")


def register_top(spark: SparkSession, tree: SummaryTree, name: str, max_level: int) -> None:
    """A table function name(lo ARRAY<INT>, hi ARRAY<INT>) with the count and sum brackets that levels up to max_level give: no job beside the call's own.

    The nodes it carries are counted first; beyond TOP_NODES it is refused.
    """
    spec = tree.spec
    corner = [f"{s}_{i + 1}" for i in range(spec.d) for s in ("lo", "hi")]
    top = tree.nodes.where(F.col("level") <= max_level)
    rows = [tuple(r) for r in top.select("level", "parent_level", "n", F.col("pos").cast("long"), F.col("neg").cast("long"), *corner).limit(TOP_NODES + 1).collect()]
    if len(rows) > TOP_NODES:
        raise ValueError(f"more than {TOP_NODES} nodes down to level {max_level}")
    ship(spark)
    sizes = [d.size for d in spec.dims]
    rests = [spec.rest(k) for k in range(spec.levels + 1)]

    class Top:
        def eval(self, lo, hi):
            box = list(zip(lo, hi, strict=True))

            def kind(ends):
                if any(b < l or a > h for (a, b), (l, h) in zip(ends, box, strict=True)):
                    return "out"
                return "in" if all(a >= l and b <= h for (a, b), (l, h) in zip(ends, box, strict=True)) else "cut"

            state = {"n": [0, 0], "s": [0, 0]}
            steps = sorted((max(r[0], 0), r) for r in rows)
            for level in range(max_level + 1):
                for at, (_, parent, n, pos, neg, *ends) in steps:
                    if at != level:
                        continue
                    own = list(zip(ends[::2], ends[1::2], strict=True))
                    if parent >= 0:
                        above = [((a >> r) << r, min((((a >> r) + 1) << r) - 1, size - 1)) for (a, _), r, size in zip(own, rests[parent], sizes, strict=True)]
                        if kind(above) != "cut":
                            continue
                        state["n"][1] -= n
                        state["s"][0] -= neg
                        state["s"][1] -= pos
                    what = kind(own)
                    if what == "in":
                        state["n"] = [x + n for x in state["n"]]
                        state["s"] = [x + pos + neg for x in state["s"]]
                    elif what == "cut":
                        state["n"][1] += n
                        state["s"][0] += neg
                        state["s"][1] += pos
                yield level, *state["n"], *state["s"]

    spark.udtf.register(name, F.udtf(Top, returnType="round int, count_lower long, count_upper long, sum_lower long, sum_upper long"))
