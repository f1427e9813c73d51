"""SQL surface, lossy buckets, versions and state around the methods."""

from __future__ import annotations

import pytest
from pyspark.sql import functions as F

from bracket import sqlapi
from bracket.operators.lossy import Buckets, value_answer
from bracket.operators.refine import trace
from bracket.operators.summary import aggregate
from bracket.plans.boxes import boxes_of
from bracket.sources.cubes import CUBES, table
from bracket.sources.store import open_current, publish_version
from bracket.streaming import updates

SF = "/root/testdata/sf0.001"
ACCT, ORDERS = CUBES["acct3"], CUBES["orders3"]


@pytest.fixture(scope="module")
def acct(spark):
    return ACCT.tree(spark, SF).stored()


def test_predicates_and_pinned_tops(acct):
    tree = sqlapi.pin_top(acct, 2)
    want = acct.cells.where("d1 in (1, 3) and d3 >= 20").agg(F.sum("item_cnt")).first()[0]
    got = sqlapi.range_bracket(tree, "count", "nation in (1, 3) and slot >= 20").orderBy(F.desc("round")).first()
    assert got["is_exact"] and int(got["lower"]) == int(got["upper"]) == want
    with pytest.raises(ValueError):
        sqlapi.range_bracket(tree, "avg", "nation in (1, 3)")


def test_sql_functions_and_table_function(spark, acct):
    sqlapi.register_functions(spark, acct, "acct")
    n = spark.sql("select count(*) from (select acct_prefix(z, 1) p, count(*) k from acct_cells group by 1 having k > 1) join acct_nodes on level = 1 and prefix = p").first()[0]
    assert n == acct.nodes.where("level = 1").count()
    sqlapi.register_top(spark, acct, "acct_top", 2)
    box = [(3, 17), (0, 4), (10, 63)]
    got = spark.sql("select * from acct_top(array(3, 0, 10), array(17, 4, 63)) order by round").collect()
    for name, low, high in (("count", "count_lower", "count_upper"), ("sum", "sum_lower", "sum_upper")):
        # Leaves and nodes below the top aren't seen by the function, so only rounds whose children are all nodes of the top agree.
        want = trace(acct, boxes_of(spark, ACCT.spec, [box]), aggregate(name)).orderBy("round").collect()
        assert (got[0][low], got[0][high]) == (int(want[0]["lower"]), int(want[0]["upper"]))
        final = want[-1]
        assert all(r[low] <= final["lower"] and final["upper"] <= r[high] for r in got)


def test_boxes_that_cut_buckets(spark):
    facts = ORDERS.facts(spark, SF)
    raw = table(spark, SF, "orders").selectExpr("CAST(datediff(o_orderdate, DATE '1995-01-01') AS INT) AS d1", "CAST(substring(o_orderpriority, 1, 1) AS INT) - 1 AS d2", "CAST(floor(o_totalprice / 1000) AS INT) AS d3", "CAST(round(o_totalprice * 100) AS BIGINT) AS m", "o_totalprice").withColumns({"day": F.col("d1"), "priority": F.col("d2")})
    assert facts.count() == raw.count()
    tree = ORDERS.tree(spark, SF)
    dims = [Buckets("day", 0, 1), Buckets("priority", 0, 1), Buckets("o_totalprice", 0, 1000)]
    even = value_answer(tree, raw, dims, [(0, 1000), (0, 5), (50_000, 200_000)]).collect()
    assert len(even) == 1 and even[0]["lower"] == even[0]["upper"] == raw.where("d1 < 1000 and o_totalprice >= 50000 and o_totalprice < 200000").count()
    odd = [(0, 1000), (0, 5), (50_500, 199_250)]
    with pytest.raises(ValueError):
        value_answer(tree, raw, dims, odd)
    for measure in (None, "m"):
        first, last = value_answer(tree, raw, dims, odd, measure, strict=False).orderBy("round").collect()
        inside = raw.where("d1 < 1000 and o_totalprice >= 50500 and o_totalprice < 199250")
        truth = inside.agg(F.sum("m")).first()[0] if measure else inside.count()
        assert first["lower"] <= truth <= first["upper"] and last["lower"] == last["upper"] == truth


def test_versions(spark, acct, tmp_path):
    path = f"file://{tmp_path}/tree"
    publish_version(acct, path, 1)
    smaller = ACCT.tree(spark, SF)
    publish_version(type(smaller)(smaller.spec, smaller.cells.limit(3), smaller.nodes.limit(2)), path, 2)
    assert open_current(spark, path).cells.count() == 3


def test_standing_boxes_keep_state(spark, tmp_path):
    facts = ACCT.facts(spark, SF)
    facts.repartition(4).write.parquet(f"file://{tmp_path}/in")
    boxes = [[(0, 24), (0, 4), (0, 63)], [(3, 17), (1, 3), (10, 50)]]
    stream = updates.read_stream(spark, f"file://{tmp_path}/in", facts.schema, files=1)
    last = {}

    def step(batch, _):
        last.update({r["qid"]: (r["items"], r["total"]) for r in batch.collect()})

    query = updates.standing_state(stream, ACCT.spec, boxes, "m").writeStream.outputMode("update").foreachBatch(step).option("checkpointLocation", f"file://{tmp_path}/log").trigger(availableNow=True).start()
    query.awaitTermination()
    for qid, box in enumerate(boxes):
        inside = facts.where(" and ".join(f"d{i + 1} between {a} and {b}" for i, (a, b) in enumerate(box)))
        assert last[qid] == tuple(inside.agg(F.count("*"), F.sum("m")).first())
