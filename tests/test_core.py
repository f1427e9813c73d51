"""The methods by hand-checked examples, invariants and brute force."""

from __future__ import annotations

import itertools
import math
import random
from dataclasses import replace

import pytest
from pyspark.sql import functions as F

from bracket.functions.codes import calendar_code, float_code, float_value
from bracket.functions.zorder import common_level, z_key
from bracket.model import CubeSpec, Dimension
from bracket.operators import baselines, pages, regions, update
from bracket.operators.answer import Answer, answer, pinned, resume
from bracket.operators.cells import build_cells, keyed
from bracket.operators.refine import at_budget, at_relative_error, at_time, exact, examined, guaranteed_error, trace, when
from bracket.operators.summary import Aggregate, UnsupportedAggregate, aggregate, register_summary
from bracket.operators.tree import build_tree, edges, tree_stats
from bracket.operators.maintain import Store, open_store
from bracket.plans.boxes import box_from_predicate, box_mix, boxes_of, full, random_boxes
from bracket.session import shared_path
from bracket.sources.cubes import CUBES, TOY_BOX, TOY_CELLS, TOY_SPEC, toy_cells
from bracket.sources.store import open_tree, read_facts, save_tree

SF = "/root/testdata/sf0.001"
ACCT, DENSE, ORDERS = CUBES["acct3"], CUBES["dense16"], CUBES["orders3"]


@pytest.fixture(scope="module")
def toy(spark):
    return build_tree(toy_cells(spark), TOY_SPEC).stored()


@pytest.fixture(scope="module")
def acct(spark):
    return ACCT.tree(spark, SF).stored()


@pytest.fixture(scope="module")
def boxes(spark):
    return random_boxes(spark, ACCT.spec, 60, 3).cache()


def rows(df):
    return sorted(map(tuple, df.collect()), key=repr)


def same(a, b):
    return a.exceptAll(b.select(*a.columns)).isEmpty() and b.select(*a.columns).exceptAll(a).isEmpty()


# Worked examples -------------------------------------------------------------------------------------


def test_worked_example_brackets(spark, toy):
    got = trace(toy, boxes_of(spark, TOY_SPEC, [TOY_BOX]), aggregate("count")).orderBy("round").collect()
    assert [(int(r["lower"]), r["estimate"], int(r["upper"]), r["is_exact"]) for r in got] == [(0, 9.375, 25, False), (8, 10.5, 13, False), (12, 12.0, 12, True)]


def test_worked_example_update(spark, toy):
    change = lambda n: spark.createDataFrame([(2, 2, n, n)], "d1 int, d2 int, item_cnt long, val long")
    gone = update.apply_batch(toy, change(-1))
    assert toy.nodes.count() == 5 and gone.nodes.count() == 4
    assert gone.nodes.where("level = 0").first()["n"] == 24
    back = update.apply_batch(gone, change(1))
    assert same(back.nodes, toy.nodes) and same(back.cells, toy.cells)


def test_census_arithmetic():
    domains = [151, 100_000, 500, 5, 5, 7, 9, 17]
    product = math.prod(domains)
    assert product > 2 * 10**14 and product / 2**40 >= 180 and 2e8 / product <= 1e-6


# Model and keys --------------------------------------------------------------------------------------


def python_key(spec, codes):
    key, at = 0, [d.bits for d in spec.dims]
    for row in spec.schedule:
        for i, n in enumerate(row):
            at[i] -= n
            key = key << n | (codes[i] >> at[i] & ((1 << n) - 1))
    return key


@pytest.mark.parametrize("splitter,align", [("halving", "top"), ("halving", "bottom"), ("cyclic", "top"), ("hierarchy", "top")])
def test_keys_and_common_levels(spark, splitter, align):
    spec = CubeSpec("t", (Dimension("a", 30, 5, (2, 3)), Dimension("b", 6), Dimension("c", 2)), splitter, align)
    rng = random.Random(1)
    codes = [(rng.randrange(30), rng.randrange(6), rng.randrange(2)) for _ in range(200)]
    df = spark.createDataFrame([(*c, *d) for c, d in zip(codes, codes[1:] + codes[:1], strict=True)], "d1 int, d2 int, d3 int, e1 int, e2 int, e3 int")
    z = df.select("*", z_key(spec).alias("z"))
    other = z.select("z", "d1", "d2", "d3", F.col("e1"), "e2", "e3").select("z", "d1", "d2", "d3", F.col("e1").alias("x1"), F.col("e2").alias("x2"), F.col("e3").alias("x3"))
    second = other.select(F.col("z").alias("za"), F.struct("d1", "d2", "d3").alias("a"), F.col("x1").alias("d1"), F.col("x2").alias("d2"), F.col("x3").alias("d3")).withColumn("zb", z_key(spec))
    for r in second.select("za", "zb", "a", F.struct("d1", "d2", "d3").alias("b"), common_level(spec, F.col("za"), F.col("zb")).alias("l")).collect():
        ka, kb = python_key(spec, tuple(r["a"])), python_key(spec, tuple(r["b"]))
        assert (r["za"], r["zb"]) == (ka, kb)
        want = max(k for k in range(spec.levels + 1) if ka >> spec.key_shift(k) == kb >> spec.key_shift(k))
        assert r["l"] == want


def test_wide_keys_give_the_same_tree(spark):
    narrow = CubeSpec("n", (Dimension("a", 1 << 20, 20), Dimension("b", 1 << 20, 20)))
    wide = CubeSpec("w", (Dimension("a", 1 << 30, 40), Dimension("b", 1 << 30, 40)), align="bottom")
    rng = random.Random(2)
    facts = spark.createDataFrame([(rng.randrange(1 << 20), rng.randrange(64)) for _ in range(300)], "d1 int, d2 int")
    a, b = build_tree(build_cells(facts, narrow), narrow), build_tree(build_cells(facts, wide), wide)
    pick = ["n_children", "n", "c"]
    assert wide.wide and rows(a.nodes.select(*pick)) == rows(b.nodes.select(*pick))
    box = boxes_of(spark, narrow, [[(100, 500_000), (3, 40)]])
    last = lambda t: trace(t, box, aggregate("count")).where("is_exact").agg(F.max("lower")).first()[0]
    assert last(a) == last(b) == facts.where("d1 between 100 and 500000 and d2 between 3 and 40").count()


def test_spec_checks_and_json():
    with pytest.raises(ValueError):
        Dimension("a", 9, 3)
    with pytest.raises(ValueError):
        Dimension("a", 8, 3, (1, 1))
    for cube in CUBES.values():
        assert CubeSpec.from_json(cube.spec.to_json()) == cube.spec
        assert cube.spec.levels <= 32 and sum(cube.spec.used(cube.spec.levels)) == cube.spec.total_bits


# Trees ------------------------------------------------------------------------------------------------


@pytest.mark.parametrize("cube", ["acct3", "orders3", "dense16"])
def test_builds_agree(spark, cube):
    cells = CUBES[cube].cells(spark, SF).cache()
    trees = [build_tree(cells, CUBES[cube].spec, m) for m in ("neighbour", "rollup", "cascade")]
    for t in trees[1:]:
        assert same(trees[0].nodes, t.nodes)


def test_tree_invariants(spark, acct):
    cells, nodes = acct.cells.count(), acct.nodes.count()
    assert nodes < cells and acct.nodes.where("n_children < 2").isEmpty()
    root = acct.nodes.where("parent_level < 0").collect()
    total = acct.cells.agg(F.sum("item_cnt").alias("n"), F.sum("val").alias("v"), F.max("val").alias("mx"), F.min("val").alias("mn")).first()
    assert len(root) == 1 and root[0]["n"] == total["n"] and root[0]["pos"] + root[0]["neg"] == total["v"] and (root[0]["mx"], root[0]["mn"]) == (total["mx"], total["mn"])
    up = edges(acct)
    assert up.count() == cells + nodes - 1
    kids = up.join(acct.items(), ["level", "key"]).groupBy(up["parent_level"].alias("level"), F.col("parent_key").alias("prefix")).agg(F.count("*").alias("k"), F.sum("n").alias("kn"), F.sum("pos").alias("kp"), F.max("mx").alias("kx"), F.max("level").alias("deep"))
    joined = acct.nodes.join(kids, ["level", "prefix"])
    assert joined.count() == nodes and joined.where("k <> n_children or kn <> n or kp <> pos or kx <> mx or deep <> deepest_child_level").isEmpty()


def test_known_sizes(spark):
    for name, cells, nodes in (("dense16", 5578, 1926), ("sparse10", 6000, 955), ("skew11", 6000, 1224), ("acct3", 149, 77), ("orders3", 1500, 919), ("events4", 999, 357)):
        tree = CUBES[name].tree(spark, SF)
        assert (tree.cells.count(), tree.nodes.count()) == (cells, nodes)


def test_dense_cube_has_a_complete_tree(spark):
    spec = CubeSpec("full", tuple(Dimension(f"x{k}", 8) for k in range(2)))
    cells = keyed(spark.createDataFrame([(a, b, 1, a - b) for a in range(8) for b in range(8)], "d1 int, d2 int, item_cnt long, val long"), spec)
    assert build_tree(cells, spec).nodes.count() == (64 - 1) // 3


def test_no_cell_and_one_cell(spark):
    for cells in ([], [(1, 2, 5)]):
        tree = build_tree(toy_cells(spark, cells) if cells else toy_cells(spark).limit(0), TOY_SPEC)
        got = trace(tree, boxes_of(spark, TOY_SPEC, [full(TOY_SPEC), [(3, 3), (3, 3)]]), aggregate("count")).where("round = 2").orderBy("qid").collect()
        assert tree.nodes.isEmpty() and [int(r["lower"]) for r in got] == [sum(c[2] for c in cells), 0] and all(r["is_exact"] for r in got)


# Brackets ---------------------------------------------------------------------------------------------

NAMES = ["count", "sum", "avg", "avg_item", "avg_extremes", "avg_tight", "max", "min", "var", "var_tight", "stddev"]


@pytest.mark.parametrize("name", NAMES)
def test_brackets_hold_the_truth_nest_and_end_exact(acct, boxes, name):
    agg = aggregate(name)
    truth = {r["qid"]: r["value"] for r in exact(acct, ACCT.spec, boxes, agg).collect()}
    by: dict[int, list] = {}
    for r in trace(acct, boxes, agg).orderBy("qid", "round").collect():
        by.setdefault(r["qid"], []).append(r)
    assert set(by) == set(truth)
    for qid, steps in by.items():
        value = truth[qid]
        assert steps[-1]["is_exact"]
        for r in steps:
            if value is None:
                continue
            low, high, v = float(r["lower"]), float(r["upper"]), float(value)
            slack = 1e-9 * max(1.0, abs(v))
            assert low - slack <= v <= high + slack and low - slack <= float(r["estimate"]) <= high + slack
        if value is None:
            assert steps[-1]["lower"] is None
        else:
            assert math.isclose(float(steps[-1]["lower"]), float(value), rel_tol=1e-6, abs_tol=1e-3) and math.isclose(float(steps[-1]["upper"]), float(value), rel_tol=1e-6, abs_tol=1e-3)
            for a, b in itertools.pairwise(steps):
                assert a["lower"] <= b["lower"] and b["upper"] <= a["upper"]


def test_average_of_negative_cells_is_bounded_soundly(spark):
    """One exact cell of -10 and a pending block of nine cells of -1: the mean may rise to -1.9."""
    spec = CubeSpec("neg", (Dimension("x", 32),))
    cells = keyed(spark.createDataFrame([(0, 1, -10)] + [(16 + k, 1, -1) for k in range(9)] + [(31, 1, 0)], "d1 int, item_cnt long, val long"), spec)
    tree = build_tree(cells, spec)
    got = trace(tree, boxes_of(spark, spec, [[(0, 24)]]), aggregate("avg")).collect()
    assert all(r["upper"] is None or r["upper"] >= -1.9 - 1e-12 for r in got) and math.isclose(got[-1]["lower"], -1.9)


def test_box_edges(spark, acct):
    spec = ACCT.spec
    ranges = [full(spec), [(0, 99), (-5, 9), (0, 500)], [(3, 2), (0, 4), (0, 63)], [(30, 40), (0, 4), (0, 63)]]
    got = trace(acct, boxes_of(spark, spec, ranges), aggregate("count")).where("round = 0").orderBy("qid").collect()
    n = spark.read.parquet(f"{SF}/customer.parquet").count()
    assert [(int(r["lower"]), int(r["upper"]), r["is_exact"]) for r in got] == [(n, n, True), (n, n, True), (0, 0, True), (0, 0, True)]
    with pytest.raises(ValueError):
        boxes_of(spark, spec, [[(0, 1)]])


def test_scan_and_descent_examine_the_same(acct, boxes):
    pick = ["qid", "round", "level", "key", "kind", "w", "n"]
    assert same(examined(acct, boxes, "scan").select(*pick), examined(acct, boxes, "blocks").select(*pick))
    assert same(examined(acct, boxes, "scan").select(*pick), examined(acct, boxes, "descend").select(*pick))


def test_regions_and_splitters_agree_on_answers(spark, acct, boxes):
    truth = {r["qid"]: int(r["value"]) for r in exact(acct, ACCT.spec, boxes, aggregate("count")).collect()}
    cells = ACCT.cells(spark, SF)
    trees = [
        build_tree(cells, replace(ACCT.spec, region="mbr")),
        replace(ACCT, spec=replace(ACCT.spec, splitter="cyclic")).tree(spark, SF),
        replace(ACCT, spec=replace(ACCT.spec, align="bottom")).tree(spark, SF),
        build_tree(cells, ACCT.spec, keep_chains=True),
        regions.build_packed(cells, ACCT.spec, 8),
        regions.build_median(cells, ACCT.spec, 5),
    ]
    for tree in trees:
        brackets = trace(tree, boxes, aggregate("count"))
        for r in brackets.collect():
            assert r["lower"] <= truth[r["qid"]] <= r["upper"]
        assert {r["qid"]: int(r["v"]) for r in brackets.where("is_exact").groupBy("qid").agg(F.max("lower").alias("v")).collect()} == truth


def test_packed_regions_overlap_and_own_each_cell_once(spark):
    tree = regions.build_packed(ACCT.cells(spark, SF), ACCT.spec, 8)
    nodes = [r.asDict() for r in tree.nodes().where(F.col("level") == tree.levels - 1).collect()]
    meet = lambda a, b: all(a[f"lo_{i}"] <= b[f"hi_{i}"] and b[f"lo_{i}"] <= a[f"hi_{i}"] for i in (1, 2, 3))
    assert any(meet(a, b) for a, b in itertools.combinations(nodes, 2))
    assert sum(n["c"] for n in nodes) == tree.cells.count()


# Interactive answers ------------------------------------------------------------------------------------


def test_answer_equals_trace_and_resumes(spark, acct):
    box = [(3, 17), (1, 3), (10, 50)]
    for name in ("sum", "max", "avg"):
        agg = aggregate(name)
        want = trace(acct, boxes_of(spark, ACCT.spec, [box]), agg).orderBy("round").collect()
        got = list(answer(acct, box, agg))
        for b, r in zip(got, want, strict=False):
            assert (b.round, b.is_exact, b.nodes_seen) == (r["round"], r["is_exact"], r["nodes_seen"])
            assert math.isclose(b.lower, float(r["lower"])) and math.isclose(b.upper, float(r["upper"])) and math.isclose(b.estimate, float(r["estimate"]))
        assert got[-1].is_exact
        first = Answer(acct, box, agg)
        steps = first.until(lambda b: False)
        next(steps), next(steps)
        steps.close()
        rest = list(resume(acct, box, agg, first.state))
        assert [b.round for b in rest] == [b.round for b in got[2:]] and rest[-1].lower == got[-1].lower


def test_stop_rules(acct):
    box = full(ACCT.spec)[:1] + [(0, 3), (5, 60)]
    early = list(answer(acct, box, aggregate("count"), at_relative_error(0.2)))
    late = list(answer(acct, box, aggregate("count")))
    assert len(early) <= len(late) and (early[-1].relative_error <= 0.2 or early[-1].is_exact)
    known = list(answer(acct, box, aggregate("count"), when(lambda low, high: low > 10)))
    assert known[-1].lower > 10
    clock = iter([0.0, 0.0, 99.0, 99.0]).__next__
    assert len(list(answer(acct, box, aggregate("count"), at_time(5, clock)))) == 2
    assert guaranteed_error(0, 0, 5) == float("inf") and guaranteed_error(8, 10.5, 13) == pytest.approx(2.5 / 10.5)


@pytest.fixture(scope="module")
def paged(acct):
    return pages.paginate(acct, 4, 4).stored()


@pytest.mark.parametrize("name", ["sum", "max"])
def test_answers_with_a_small_top_equal_traces(spark, acct, name):
    box = [(3, 17), (1, 3), (10, 50)]
    tree, agg = replace(acct), aggregate(name)
    assert pinned(tree, 10).level == 1  # later rounds read the stored levels
    want = trace(acct, boxes_of(spark, ACCT.spec, [box]), agg).orderBy("round").collect()
    got = list(answer(tree, box, agg))
    assert [(b.round, b.nodes_seen, b.lower, b.upper) for b in got] == [(r["round"], r["nodes_seen"], float(r["lower"]), float(r["upper"])) for r in want[: len(got)]]
    plan = Answer(replace(acct), box, agg)._level(acct.levels)._jdf.queryExecution().executedPlan().toString()
    assert "PushedFilters" in plan and "GreaterThanOrEqual(z," in plan


@pytest.mark.parametrize("order", ["hops", "widest"])
def test_orders_of_refinement_end_alike(acct, order):
    box = [(3, 17), (1, 3), (10, 50)]
    level, other = (list(answer(acct, box, aggregate("sum"), **how)) for how in ({}, {"order": order}))
    assert (other[-1].lower, other[-1].upper, other[-1].is_exact) == (level[-1].lower, level[-1].upper, True)
    assert all(b.lower <= level[-1].lower <= b.upper for b in other) and all(a.upper - a.lower >= b.upper - b.lower for a, b in itertools.pairwise(other))


def test_steps_by_page_budgets_and_deadlines(acct, paged):
    box, agg = [(3, 17), (1, 3), (10, 50)], aggregate("sum")
    last = list(answer(acct, box, agg))[-1]
    steps = list(answer(paged, box, agg, step="page"))
    assert (steps[-1].lower, steps[-1].is_exact) == (last.lower, True) and len(steps) > ACCT.spec.levels + 1
    assert all(b.lower <= last.lower <= b.upper for b in steps) and [b.pages_seen for b in steps] == sorted(b.pages_seen for b in steps)
    few = list(answer(paged, box, agg, at_budget(pages=3), step="page"))
    assert few[-1].pages_seen == 3 and not few[-1].is_exact
    part = Answer(paged, box, agg, step="page")
    seen = list(itertools.islice(part.until(lambda b: False), 5))
    rest = list(resume(paged, box, agg, part.state, step="page"))
    assert rest[0].pages_seen >= seen[-1].pages_seen and rest[-1].lower == last.lower
    late = Answer(acct, box, agg)
    assert len(list(late.until(lambda b: b.is_exact, seconds=0.0))) <= 2 and late.state["round"] < ACCT.spec.levels
    with pytest.raises(ValueError):
        Answer(replace(acct, kept=False), box, agg)
    with pytest.raises(ValueError):
        Answer(acct, box, agg, step="page")


def test_errors_join_traces_with_the_truth(acct, boxes):
    agg = aggregate("count")
    got = pages.errors(trace(acct, boxes, agg), exact(acct, ACCT.spec, boxes, agg)).collect()
    for r in got:
        low, mid, high, v = (float(r[c]) for c in ("lower", "estimate", "upper", "value"))
        assert r["holds"] and r["width"] == high - low and r["guaranteed_error"] == guaranteed_error(low, mid, high)
        assert r["actual_error"] == (0 if mid == v else math.inf if v == 0 else abs(mid - v) / abs(v)) and (not r["is_exact"] or r["actual_error"] == 0)
    report = {r["round"]: r for r in pages.error_report(trace(acct, boxes, agg), exact(acct, ACCT.spec, boxes, agg)).collect()}
    assert report[ACCT.spec.levels]["mean_actual"] == 0 and all(r["missed"] == 0 for r in report.values())


def test_unsupported_and_registered_aggregates(acct, boxes):
    with pytest.raises(UnsupportedAggregate):
        aggregate("median")
    base = aggregate("sum")
    register_summary("negated", lambda: Aggregate("negated", lambda: tuple(-c for c in base.bracket()[::-1]), lambda: -base.exact(), base.empty, nested=True))
    got = {r["qid"]: int(r["lower"]) for r in trace(acct, boxes, aggregate("negated")).where(F.col("round") == ACCT.spec.levels).collect()}
    want = {r["qid"]: -int(r["value"]) for r in exact(acct, ACCT.spec, boxes, base).collect()}
    assert got == want


# Boxes, codes -------------------------------------------------------------------------------------------


def test_box_mix(spark):
    spec = CUBES["skew11"].spec
    mix = {r["kind"]: r["ranges"] / (30_000 * spec.d) for r in box_mix(spark, spec, 30_000).collect()}
    assert all(abs(mix[k] - p) < 0.01 for k, p in (("prefix", 0.3), ("interior", 0.1), ("point", 0.1), ("full", 0.5)))


def test_predicates_become_boxes():
    spec = TOY_SPEC
    assert box_from_predicate(spec, "x < 3 and y >= 1") == [[(0, 2), (1, 3)]]
    assert box_from_predicate(spec, "x <> 1") == [[(0, 0), (0, 3)], [(2, 3), (0, 3)]]
    assert box_from_predicate(spec, "x in (3, 0) and y between 1 and 2") == [[(0, 0), (1, 2)], [(3, 3), (1, 2)]]
    assert box_from_predicate(spec, "x > 9") == []
    with pytest.raises(ValueError):
        box_from_predicate(spec, "w = 1")


def test_float_codes_keep_order(spark):
    values = [float("-inf"), -1e308, -2.5, -5e-324, -0.0, 0.0, 5e-324, 1.0, 1.0000000000000002, 1e308, float("inf")]
    got = [r[0] for r in spark.createDataFrame([(v,) for v in values], "x double").coalesce(1).select(float_code(F.col("x"))).collect()]
    assert got == sorted(got) and got[4] == got[5] and len(set(got)) == len(values) - 1
    extra = spark.createDataFrame([(float("nan"),), (None,)], "x double").select(float_code(F.col("x"))).collect()
    assert {r[0] for r in extra} == {None, max(r[0] for r in extra if r[0] is not None)} and max(r[0] for r in extra if r[0] is not None) > got[-1]
    back = spark.createDataFrame([(v,) for v in (-2.5, 0.0, 1.0, 12345.678)], "x double").select("x", float_value(float_code(F.col("x"))).alias("y")).collect()
    assert all(r["x"] == r["y"] for r in back)


def test_ranges_of_floats_are_boxes_of_digits():
    from bracket.functions.codes import _float_digits, float_ranges

    rng = random.Random(8)
    values = [rng.choice([-1, 1]) * rng.random() * 10.0 ** rng.randrange(-3, 6) for _ in range(60)] + [0.0, 1.0, math.nextafter(1.0, 2), math.nextafter(1.0, 0)]
    for _ in range(300):
        low, high = sorted(rng.sample(values, 2))
        boxes = float_ranges(low, high)
        assert len(boxes) <= 5
        for v in values:
            inside = sum(all(a <= x <= b for x, (a, b) in zip(_float_digits(v), box, strict=True)) for box in boxes)
            assert inside == (low <= v <= high)
    assert float_ranges(1.0, 1.0) and not float_ranges(2.0, 1.0)


def test_calendar_codes_nest(spark):
    df = spark.sql("select explode(sequence(date'1999-01-01', date'1999-12-31')) as d")
    got = [r[0] for r in df.select(calendar_code(F.col("d"), 1995)).collect()]
    assert len(set(got)) == 365 and {c >> 9 for c in got} == {4}


# Pages and baselines --------------------------------------------------------------------------------------


def test_pages(spark):
    tree = pages.paginate(DENSE.tree(spark, SF), 55, 260).stored()
    boxes = random_boxes(spark, DENSE.spec, 40, 2)
    agg = aggregate("sum")
    brackets = trace(tree, boxes, agg).cache()
    ideal = {r["qid"]: r for r in pages.ideal_pages(tree, boxes).collect()}
    assert all(r["index_pages"] <= r["scan_pages"] for r in ideal.values())
    paid = {(r["qid"], r["threshold"]): r for r in pages.tree_pages(tree, boxes, agg, [0.0, 0.2, 0.5], brackets).collect()}
    for q in ideal:
        costs = [paid[q, t]["inner_pages"] + paid[q, t]["leaf_pages"] for t in (0.5, 0.2, 0.0)]
        assert costs == sorted(costs)
    whole = boxes_of(spark, DENSE.spec, [full(DENSE.spec)])
    got = pages.tree_pages(tree, whole, agg, [0.0], trace(tree, whole, agg)).first()
    assert (got["inner_pages"], got["leaf_pages"], got["nodes"]) == (1, 0, 1)
    directory = pages.page_directory(tree)
    found = pages.locate_page(directory, tree.nodes.select("level", F.col("prefix").alias("key")), tree.spec).withColumnRenamed("key", "prefix").join(tree.nodes.select("level", "prefix", F.col("page_no").alias("own")), ["level", "prefix"])
    assert found.where("page_no <> own").isEmpty() and found.count() == tree.nodes.count()
    assert pages.choose_access(tree, full(DENSE.spec)) == "prune"


def test_report_has_the_reported_shape(spark):
    from bracket.registry import page_report

    mean = {(r["bin"], r["method"]): r["mean_pages"] for r in page_report("dense16", "sum", 300)(spark, "/root/testdata/sf0.01").collect()}
    assert mean[4, "tree_0.00"] < mean[4, "ideal_index"] <= mean[4, "ideal_scan"]
    assert all(mean[b, "tree_0.20"] <= mean[b, "tree_0.00"] for b in range(5)) and mean[0, "ideal_index"] < mean[0, "tree_0.00"]


def test_baselines(spark):
    cells, box = DENSE.cells(spark, SF).cache(), [(2, 9), (0, 15), (4, 11), (3, 3)]
    got = baselines.index_intersect(cells, DENSE.spec, box).count()
    sizes = [r["hits"] for r in baselines.intersect_sizes(cells, DENSE.spec, box).orderBy("dimension").collect()]
    assert got == sizes[0] <= min(sizes[1:]) and round(baselines.intersect_share(0.8, 15), 3) == 0.035
    with pytest.raises(ValueError):
        baselines.bucket_answer(baselines.buckets(cells, DENSE.spec, 0, 4), 4, 1, 7)
    total = cells.where("d1 < 8").agg(F.sum("val")).first()[0]
    assert baselines.bucket_answer(baselines.buckets(cells, DENSE.spec, 0, 4), 4, 0, 7).first()["val"] == total
    s = baselines.sample_answer(cells, DENSE.spec, box, 0.5).first()
    assert s["low"] <= s["estimate"] <= s["high"]


# Updates -----------------------------------------------------------------------------------------------


def random_delta(spark, cells, seed):
    """Inserts, changes, sign changes and deletions of existing and new cells."""
    rng = random.Random(seed)
    out = []
    for r in rng.sample(cells, 40):
        kind = rng.randrange(3)
        out.append((r["d1"], r["d2"], r["d3"], *((-r["item_cnt"], -r["val"]) if kind == 0 else (0, -2 * r["val"]) if kind == 1 else (1, 777))))
    out += [(rng.randrange(25), rng.randrange(5), rng.randrange(64), 1, rng.randrange(-10**6, 10**6)) for _ in range(20)]
    return spark.createDataFrame(out, "d1 int, d2 int, d3 int, item_cnt long, val long")


@pytest.mark.parametrize("buckets", [1, 16, 1 << 12])
def test_updates_equal_rebuilding(spark, acct, buckets):
    cells = [r.asDict() for r in acct.cells.collect()]
    delta = random_delta(spark, cells, buckets)
    base = build_tree(keyed(acct.cells.select("d1", "d2", "d3", "item_cnt", "val"), ACCT.spec, buckets), ACCT.spec)
    after = update.apply_batch(base, delta, buckets)
    from bracket.operators.cells import merge_cells

    want = build_tree(merge_cells(acct.cells, delta, ACCT.spec), ACCT.spec)
    assert same(after.nodes, want.nodes) and same(after.cells.drop("cut"), want.cells.drop("cut"))


def test_batches_equal_singles(spark, acct):
    cells = [r.asDict() for r in acct.cells.collect()]
    delta = random_delta(spark, cells, 5).limit(4).cache()
    at_once = update.apply_batch(acct, delta)
    one = acct
    for r in delta.collect():
        one = update.apply_batch(one, spark.createDataFrame([tuple(r)], delta.schema))
    assert same(one.nodes, at_once.nodes)


def test_path_maintenance_and_extremes(spark, acct):
    top = acct.cells.orderBy(F.desc("val")).limit(3).select("d1", "d2", "d3", F.lit(0).cast("long").alias("item_cnt"), (F.col("val") * -3).alias("val"))
    after = update.maintain_path(acct, top)
    want = build_tree(keyed(after.cells.select("d1", "d2", "d3", "item_cnt", "val"), ACCT.spec), ACCT.spec)
    assert same(after.nodes, want.nodes)


def test_update_batches_span_buckets(spark):
    from bracket.registry import _EVEN, _ODD, DENSE, signed

    d = "/root/testdata/sf0.001"
    tree, delta = _EVEN.tree(spark, d), signed(_ODD.cells(spark, d), DENSE.spec, 1).cache()
    n = delta.count()
    got = {size: update.update_cost(tree, delta, size).first() for size in (1, 100, 10_000)}
    assert {k: r["batches"] for k, r in got.items()} == {k: -(-n // k) for k in got} and all(r["cells"] == n for r in got.values())
    assert got[1]["batch_nodes"] == got[1]["single_visits"] > got[100]["batch_nodes"] > got[10_000]["batch_nodes"]


def test_update_costs(spark, acct):
    delta = random_delta(spark, [r.asDict() for r in acct.cells.collect()], 9)
    for size in (1, 10):
        r = update.update_cost(acct, delta, size).first()
        assert r["batch_nodes"] <= r["single_visits"] <= r["cells"] * (ACCT.spec.levels + 1)


def test_overlay_adds_up_and_leaves_the_base(spark, acct, boxes):
    before = rows(acct.nodes)
    delta = random_delta(spark, [r.asDict() for r in acct.cells.collect()], 16)
    from bracket.operators.cells import merge_cells

    new = merge_cells(acct.cells, delta, ACCT.spec)
    truth = {r["qid"]: int(r["value"]) for r in exact(new, ACCT.spec, boxes, aggregate("sum")).collect()}
    count = {r["qid"]: int(r["value"]) for r in exact(new, ACCT.spec, boxes, aggregate("count")).collect()}
    lost = delta.unionByName(acct.cells.select(*delta.columns)).groupBy("d1", "d2", "d3").agg(F.sum("item_cnt").alias("n"), F.sum("val").alias("v"))
    assert lost.where("n = 0").count() > 0 and lost.where("n < 0 or (n = 0 and v <> 0)").isEmpty()  # whole cells go, and nothing is left of them
    for r in update.overlay(acct, delta).trace(boxes).collect():
        assert r["sum_lower"] <= truth[r["qid"]] <= r["sum_upper"] and r["count_lower"] <= count[r["qid"]] <= r["count_upper"]
        if r["round"] == ACCT.spec.levels:
            assert r["sum_lower"] == r["sum_upper"] and r["count_lower"] == r["count_upper"]
    assert rows(acct.nodes) == before


def test_a_store_writes_what_a_delta_touches(spark, acct):
    store = Store(spark, shared_path(spark, "store"), ACCT.spec, 256)
    with pytest.raises(ValueError):
        store.tree()
    first = store.create(acct.cells)
    assert first.cells == acct.cells.count() and same(store.tree().nodes, acct.nodes)
    one = acct.cells.limit(1).select("d1", "d2", "d3", F.lit(1).cast("long").alias("item_cnt"), F.lit(5).cast("long").alias("val"))
    (small,) = store.update(one)
    assert small.buckets == 1 and small.cells + small.nodes < (first.cells + first.nodes) / 4
    delta = random_delta(spark, [r.asDict() for r in store.tree().cells.collect()], 21)
    from bracket.operators.cells import merge_cells

    want = build_tree(merge_cells(store.tree().cells, delta, ACCT.spec), ACCT.spec).stored()
    store.update(delta, batch_size=25)
    now = open_store(spark, store.path).tree()
    assert same(now.nodes, want.nodes) and same(now.cells.drop("cut"), want.cells.drop("cut"))
    assert same(store.tree(0).nodes, acct.nodes)  # readers of an older version see it whole
    version = store.compact().version
    assert store.versions()[-1] == version and same(store.tree().nodes, want.nodes)
    change = update.structure_change(acct, want).first()
    assert change["created"] - change["removed"] == want.nodes.count() - acct.nodes.count()


def test_a_stream_keeps_a_tree(spark, tmp_path):
    from bracket.streaming import updates

    facts = ACCT.facts(spark, SF)
    facts.repartition(4).write.parquet(f"file://{tmp_path}/in")
    store = Store(spark, f"file://{tmp_path}/store", ACCT.spec, 16)
    for log in ("a", "a", "b"):  # the second run finds nothing new; a new log replays batches whose numbers are known
        updates.maintain_tree(updates.read_stream(spark, f"file://{tmp_path}/in", facts.schema, files=2), "m", store, f"file://{tmp_path}/{log}").awaitTermination()
    assert len(store.versions()) == 2 and same(store.tree().nodes, ACCT.tree(spark, SF).nodes)


# Storage, streams, plans ---------------------------------------------------------------------------------


def test_trees_survive_storage(spark, acct, tmp_path):
    save_tree(acct, f"file://{tmp_path}/tree")
    back = open_tree(spark, f"file://{tmp_path}/tree")
    assert back.spec == acct.spec and same(back.nodes, acct.nodes) and same(back.cells, acct.cells)


def test_facts_from_other_formats(spark, tmp_path):
    facts = ACCT.facts(spark, SF).limit(50)
    for kind in ("csv", "json", "orc"):
        facts.write.format(kind).save(f"file://{tmp_path}/{kind}")
        assert rows(read_facts(spark, kind, f"file://{tmp_path}/{kind}", facts.schema)) == rows(facts)


def test_replayed_batches_count_once(spark, tmp_path):
    from bracket.streaming import updates

    facts = ACCT.facts(spark, SF)
    facts.repartition(5).write.parquet(f"file://{tmp_path}/in")
    for log in ("a", "b"):  # a new log replays every batch
        stream = updates.read_stream(spark, f"file://{tmp_path}/in", facts.schema, files=2)
        updates.write_deltas(stream, ACCT.spec, "m", f"file://{tmp_path}/deltas", f"file://{tmp_path}/{log}").awaitTermination()
    got = updates.current_cells(spark, ACCT.spec, f"file://{tmp_path}/deltas")
    assert same(got, ACCT.cells(spark, SF))


def test_late_and_repeated_events(spark, tmp_path):
    from bracket.streaming import updates

    events = spark.read.parquet(f"{SF}/events.parquet").withColumn("ts", F.col("ts").cast("timestamp"))
    events.unionByName(events.where("event_id % 100 = 0")).coalesce(1).write.parquet(f"file://{tmp_path}/in")
    stream = updates.read_stream(spark, f"file://{tmp_path}/in", events.schema)
    assert updates.drained(updates.deduplicated(stream, late="60 days"), "dedup").count() == events.count()


def plan_of(df):
    return df._jdf.queryExecution().executedPlan().toString()


def test_plans(spark, acct):
    plan = plan_of(DENSE.cells(spark, SF))
    assert "SinglePartition" not in plan and plan.count("Exchange") <= 2 and "l_comment" not in plan
    from bracket.operators.tree import neighbour_levels

    bucketed = DENSE.cells(spark, SF).repartition(4, "cut")
    inner = plan_of(neighbour_levels(bucketed, DENSE.spec).groupBy("cut").count())
    assert inner.count("hashpartitioning(cut") <= 3
    pruned = spark.read.parquet(f"{SF}/lineitem.parquet").where("l_orderkey > 5").select("l_partkey")
    assert "PushedFilters: [IsNotNull(l_orderkey), GreaterThan(l_orderkey" in plan_of(pruned)


def test_hierarchy_helps_aligned_boxes(spark):
    from bracket.registry import hierarchy_visits

    seen = {(r["cube"], r["aligned"]): r["mean_nodes"] for r in hierarchy_visits(spark, SF).collect()}
    assert seen["orders_calendar", True] <= seen["orders_days", True]
    assert seen["orders_calendar", True] < seen["orders_calendar", False]


def test_stats_add_up(acct):
    by = {r["level"]: r for r in tree_stats(acct).collect()}
    assert by[0]["nodes"] == 1 and by[ACCT.spec.levels]["nodes"] == acct.cells.count()
    assert sum(r["children"] for r in by.values()) == acct.nodes.count() - 1 + acct.cells.count()


def test_toy_cells_are_those_printed():
    assert sum(n for _, _, n in TOY_CELLS) == 25 and len(TOY_CELLS) == 10


def test_registry_names_match():
    import __spark_entry__ as entry

    assert set(entry.oracle_sql()) <= set(entry.queries())
