"""One box, step by step: quick first brackets from a pinned top, then pruned scans of what the box still cuts.

The upper levels of a kept tree are pinned on the driver (at most TOP_NODES nodes, counted level by level before), so that their
rounds need no job. A deeper round reads one level of nodes, or the cells at last, only inside the key ranges of pinned nodes that the
box cuts; if these hold most of the cube the level is scanned whole. Brackets are those of a trace of the same box.
"""

from __future__ import annotations

import threading
import time
from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from bracket.model import check_codes
from bracket.operators.refine import Bracket, Stop, at_exact, contained, corners, disjoint, totals, weighed
from bracket.operators.summary import GRAIN, Aggregate
from bracket.operators.tree import HALF, WIDE_SUMMARY, SummaryTree, halves
from bracket.session import compilable

#: Nodes that may be pinned, key ranges that a scan may name, and the share of cells from which a level is scanned whole.
TOP_NODES, RANGES, SCAN_SHARE = 100_000, 64, 0.5
STATE = [f"{k}_{s}" for k in "epw" for s in ("n", "c", *WIDE_SUMMARY)]


@dataclass
class Top:
    """Nodes of levels 0 .. level as arrays, by level and key; up: the row of a node's parent, -1 for the root."""

    level: int
    levels: np.ndarray
    keys: list
    deepest: np.ndarray
    up: np.ndarray
    low: np.ndarray
    high: np.ndarray
    cols: dict[str, np.ndarray]
    pages: np.ndarray | None


def pinned(tree: SummaryTree, most: int = TOP_NODES) -> Top:
    """The tree's upper levels, read once for each tree."""
    held = tree.__dict__.get("_top")
    if held is not None:
        return held
    spec = tree.spec
    sizes = {r["level"]: r["n"] for r in tree.nodes.groupBy("level").agg(F.count("*").alias("n")).collect()}
    level, so_far = -1, 0
    while level + 1 < spec.levels and (so_far := so_far + sizes.get(level + 1, 0)) <= most:
        level += 1
    corner = [c for i in range(spec.d) for c in (f"lo_{i + 1}", f"hi_{i + 1}")]
    page = ["page_no"] if "page_no" in tree.nodes.columns else []
    wide = halves({s: F.col(s) for s in WIDE_SUMMARY})
    got = tree.nodes.where(F.col("level") <= level).select("level", "prefix", "parent_level", "deepest_child_level", *corner, "n", "c", "mx", "mn", *wide, *page).toArrow()
    got = got.take(np.lexsort((np.array(got["prefix"].to_pylist(), dtype=str if spec.wide else np.int64), got["level"].to_numpy())))
    keys, levels, parents = got["prefix"].to_pylist(), got["level"].to_numpy(), got["parent_level"].to_pylist()
    at = {(int(k), key): i for i, (k, key) in enumerate(zip(levels, keys, strict=True))}
    lift = (lambda key, own, to: key[: spec.hex_width(to)]) if spec.wide else (lambda key, own, to: key >> spec.key_shift(to) - spec.key_shift(own))
    up = np.array([at[p, lift(key, int(own), p)] if p >= 0 else -1 for key, own, p in zip(keys, levels, parents, strict=True)], dtype=np.int64)
    side = lambda s: np.stack([got[f"{s}_{i + 1}"].to_numpy() for i in range(spec.d)], axis=1).astype(np.int64)
    cols = {c: got[c].to_numpy() for c in got.column_names if c in ("n", "c", "mx", "mn") or c[:-2] in WIDE_SUMMARY}
    top = Top(level, levels, keys, got["deepest_child_level"].to_numpy(), up, side("lo"), side("hi"), cols, got["page_no"].to_numpy() if page else None)
    object.__setattr__(tree, "_top", top)
    return top


class Answer:
    """Brackets of one box. Iterate until(); stop at any time; iterate again, or resume() from `state`, to go on without repeating anything.

    order, of the pinned part: 'level' (all nodes of a level), 'hops' (all children of cut nodes) or 'widest' (children of the
    WIDEST nodes that leave most open). step: 'round' or, for paginated trees in level order, 'page': a bracket after each page.
    """

    WIDEST = 64

    def __init__(self, tree: SummaryTree, box: list[tuple[int, int]], agg: Aggregate, state: dict | None = None, order: str = "level", step: str = "round"):
        if not tree.kept:
            raise ValueError("store or cache the tree first: every round would build it again")
        if agg.ordered:
            raise ValueError(f"{agg.name} needs an order of all pending nodes; ask trace()")
        if step == "page" and (order != "level" or "page_no" not in tree.nodes.columns):
            raise ValueError("steps by page need a paginated tree in level order")
        check_codes(tree.spec, [a for a, _ in box], [b for _, b in box])
        self.tree, self.agg, self.order, self.step = tree, agg, order, step
        self.spark = tree.nodes.sparkSession
        compilable(self.spark)
        self.tag = f"bracket-answer-{id(self)}"
        ends = [(max(a, 0), min(b, d.size - 1)) for (a, b), d in zip(box, tree.spec.dims, strict=True)]
        self.box = [(1 << 30, -1)] * len(ends) if any(a > b for a, b in ends) else ends
        self.top = pinned(tree)
        self._judge()
        self.state = state or {"round": -1, "page": None, "seen": 0, "pages": 0, "done": np.zeros(len(self.top.levels), dtype=bool), "sums": dict.fromkeys(STATE, 0), "mx": None, "mn": None, "bracket": None}

    def _judge(self) -> None:
        """Kind and share of every pinned node, and its share less its parent's."""
        t = self.top
        lo, hi = (np.array([x[k] for x in self.box], dtype=np.int64) for k in (0, 1))
        share = np.ones(len(t.levels))
        for i in range(self.tree.spec.d):  # in the order of share(): products of doubles must come out alike
            share = share * (np.maximum(np.minimum(t.high[:, i], hi[i]) - np.maximum(t.low[:, i], lo[i]) + 1, 0).astype(float) / (t.high[:, i] - t.low[:, i] + 1).astype(float))
        self.cut = (share != 0) & (share != 1)
        self.into = share == 1
        self.weight = share - np.where(t.up >= 0, share[t.up], 0.0)
        self.looked = (t.up < 0) | self.cut[t.up]

    # The pinned part ---------------------------------------------------------------------------------

    def _take(self, rows: np.ndarray) -> None:
        """Examine pinned nodes."""
        t, sums, s = self.top, self.state["sums"], self.state
        into, cut, root, w = self.into[rows], self.cut[rows], t.up[rows] < 0, self.weight[rows]
        s["seen"] += int((into | cut).sum())
        for name in ("n", "c"):
            x = t.cols[name][rows]
            sums[f"e_{name}"] += int(x[into].sum())
            sums[f"p_{name}"] += int(x[cut].sum()) - int(x[~root].sum())
            sums[f"w_{name}"] += int(np.floor(x.astype(float) * w * GRAIN + 0.5).astype(np.int64).sum())
        for name in WIDE_SUMMARY:
            h, low = t.cols[f"{name}_h"][rows], t.cols[f"{name}_l"][rows]
            total = lambda m: int(h[m].sum()) * HALF + int(low[m].sum())  # noqa: B023, E731
            sums[f"e_{name}"] += total(into)
            sums[f"p_{name}"] += total(cut) - total(~root)
            x = t.cols[f"{name}_d"][rows] * w * GRAIN
            g = np.where(np.abs(x) < float(1 << 52), np.sign(x) * np.floor(np.abs(x) + 0.5), x)
            high = np.floor(g / HALF)
            sums[f"w_{name}"] += int(high.astype(np.int64).sum()) * HALF + int((g - high * HALF).astype(np.int64).sum())
        if into.any():
            self._extend(int(t.cols["mx"][rows][into].max()), int(t.cols["mn"][rows][into].min()))
        s["done"][rows] = True

    def _extend(self, mx: int | None, mn: int | None) -> None:
        s = self.state
        s["mx"] = mx if s["mx"] is None else s["mx"] if mx is None else max(s["mx"], mx)
        s["mn"] = mn if s["mn"] is None else s["mn"] if mn is None else min(s["mn"], mn)

    def _next_pinned(self) -> np.ndarray:
        """The rows of the next step; none if the pinned part is through."""
        t, open_ = self.top, self.looked & ~self.state["done"]
        if self.order == "level":
            while self.state["round"] < t.level:
                self.state["round"] += 1
                rows = np.flatnonzero(open_ & (t.levels == self.state["round"]))
                return rows
            return np.zeros(0, dtype=np.int64)
        ready = open_ & ((t.up < 0) | self.state["done"][t.up])
        if self.order == "widest" and ready.any() and (t.up[ready] >= 0).all():
            parents = np.unique(t.up[ready])
            width = t.cols["n"][parents].astype(float) if self.agg.name == "count" else t.cols["pos_d"][parents] - t.cols["neg_d"][parents]
            ready &= np.isin(t.up, parents[np.argsort(-width, kind="stable")[: self.WIDEST]])
        return np.flatnonzero(ready)

    # Deeper rounds -----------------------------------------------------------------------------------

    def frontier(self) -> np.ndarray:
        """Pinned nodes that the box cuts and that have children below the pinned levels."""
        return np.flatnonzero(self.looked & self.cut & (self.top.deepest > self.top.level))

    def access(self) -> str:
        """'scan' if the frontier holds at least SCAN_SHARE of the cube's cells, else 'prune'."""
        t, rows = self.top, self.frontier()
        held = int(t.cols["c"][rows][t.levels[rows] == t.levels[rows].max()].sum()) if len(rows) else 0
        return "scan" if len(t.levels) and held >= SCAN_SHARE * int(t.cols["c"][0]) else "prune"

    def _ranges(self) -> list[tuple]:
        """Key ranges, at the level of cells, of the frontier; near ones are put together until they are few."""
        spec, t = self.tree.spec, self.top
        found = []
        for i in self.frontier().tolist():
            if spec.wide:
                found.append((t.keys[i], t.keys[i] + "~"))
            else:
                shift = spec.key_shift(int(t.levels[i]))
                found.append((t.keys[i] << shift, ((t.keys[i] + 1) << shift) - 1))
        out: list[list] = []
        for a, b in sorted(found):
            if out and (a <= out[-1][1] or (not spec.wide and a == out[-1][1] + 1)):
                out[-1][1] = max(out[-1][1], b)
            else:
                out.append([a, b])
        if len(out) > RANGES:
            gaps = [0] * (len(out) - 1) if spec.wide else [y[0] - x[1] for x, y in zip(out, out[1:], strict=False)]
            split = set(sorted(range(len(gaps)), key=lambda k: (-gaps[k], k))[: RANGES - 1])
            merged = [out[0]]
            for k, part in enumerate(out[1:]):
                if k in split:
                    merged.append(part)
                else:
                    merged[-1][1] = part[1]
            out = merged
        return [tuple(x) for x in out]

    def _level(self, level: int) -> DataFrame:
        """What the round of a level examines."""
        spec = self.tree.spec
        items = self.tree.parented().where(F.col("level") == level)
        if self.access() == "prune":
            shift = 0 if spec.wide else spec.key_shift(level)
            inside: Column = F.lit(False)
            for a, b in self._ranges():
                inside = inside | F.col("key").between(*((a, b) if spec.wide else (a >> shift, b >> shift)))
            items = items.where(inside)
        ends = {f"{s}_{i + 1}": F.lit(x[k]) for i, x in enumerate(self.box) for k, s in enumerate(("blo", "bhi"))}
        parent, box = corners(spec, "plo", "phi"), corners(spec, "blo", "bhi")
        pairs = items.withColumns(ends).where((F.col("parent_level") < 0) | ~(disjoint(parent, box) | contained(parent, box)))
        return weighed(pairs.withColumn("qid", F.lit(0).cast("long")), spec)

    def _absorb(self, row) -> None:
        s = self.state
        for k in STATE:
            s["sums"][k] += int(row[k] or 0)
        s["seen"] += int(row["seen"] or 0)
        self._extend(row["e_mx"], row["e_mn"])

    def _pending_extremes(self, level: int, before: bool) -> tuple:
        """Extremes of cut nodes with children after a round; before: of those with children in it, too."""
        t = self.top
        least = level - 1 if before else level
        rows = np.flatnonzero(self.looked & self.cut & self.state["done"] & (t.deepest > least if self.order == "level" or level > t.level else self._unfinished()))
        mx, mn = ([int(t.cols["mx"][rows].max()), int(t.cols["mn"][rows].min())] if len(rows) else [None, None])
        if level > t.level and level < self.tree.levels + before:
            spec = self.tree.spec
            own, box = corners(spec, "lo", "hi"), [(F.lit(a), F.lit(b)) for a, b in self.box]
            deep = self.tree.nodes.where((F.col("level") > t.level) & (F.col("level") <= level) & (F.col("deepest_child_level") > least) & ~disjoint(own, box) & ~contained(own, box))
            far = deep.agg(F.max("mx"), F.min("mn")).first()
            mx, mn = max((x for x in (mx, far[0]) if x is not None), default=None), min((x for x in (mn, far[1]) if x is not None), default=None)
        return mx, mn

    def _unfinished(self) -> np.ndarray:
        """Pinned nodes some of whose children aren't examined."""
        t = self.top
        waiting = np.zeros(len(t.levels), dtype=bool)
        rest = np.flatnonzero((t.up >= 0) & ~self.state["done"])
        waiting[t.up[rest]] = True
        return waiting | (t.deepest > t.level)

    # Brackets ----------------------------------------------------------------------------------------

    def _bracket(self, began: float, within: bool = False) -> Bracket:
        """The bracket of the state, by the aggregate's own columns over a one-row relation: Spark folds it without a job."""
        s = self.state
        level = s["round"]
        values = {k: (v, "DECIMAL(38,0)") for k, v in s["sums"].items()} | {"e_mx": (s["mx"], "BIGINT"), "e_mn": (s["mn"], "BIGINT")}
        ends = self._pending_extremes(level, within) if self.agg.extremes else (None, None)
        values |= {"p_mx": (ends[0], "BIGINT"), "p_mn": (ends[1], "BIGINT")}
        row = ", ".join(f"CAST({'NULL' if v is None else v} AS {kind})" if v is None or kind == "BIGINT" else f"CAST('{v}' AS {kind})" for v, kind in values.values())
        one = self.spark.sql(f"SELECT * FROM VALUES ({row}) AS t({', '.join(values)})")
        low, mid, high = (float(x) if x is not None else None for x in one.select(*self.agg.bracket()).first())
        e_c, p_c = s["sums"]["e_c"], s["sums"]["p_c"]
        if not self.agg.nested and (e_c or p_c):
            if s["bracket"]:
                low = max((x for x in (low, s["bracket"][0]) if x is not None), default=None)
                high = min((x for x in (high, s["bracket"][1]) if x is not None), default=None)
            if None not in (low, mid, high):
                mid = max(low, min(high, mid))
        s["bracket"] = (low, high)
        return Bracket(level, low, mid, high, not e_c, not p_c, s["seen"], time.monotonic() - began, s["pages"])

    def _by_page(self, pages: np.ndarray, rows: np.ndarray) -> Iterator[np.ndarray]:
        for page in np.unique(pages[rows]):
            if self.state["page"] is None or page > self.state["page"]:
                part = rows[pages[rows] == page]
                self.state["page"] = int(page)
                self.state["pages"] += bool((self.into | self.cut)[part].any())
                yield part

    def _steps(self) -> Iterator[Bracket]:
        s, t = self.state, self.top
        if not len(t.levels) and s["round"] < 0:  # one cell or none: there is no node above it
            began, row = time.monotonic(), totals(self._level(self.tree.levels)).first()
            if row:
                self._absorb(row)
            s["round"] = 0
            yield self._bracket(began)
        while True:
            began = time.monotonic()
            if self.order == "level":
                if s["round"] >= t.level and s["page"] is None:
                    break
                if s["page"] is None:
                    rows = self._next_pinned()
                else:
                    rows = np.flatnonzero(self.looked & (t.levels == s["round"]))
            elif s["round"] >= t.level or not len(rows := self._next_pinned()):
                s["round"] = max(s["round"], t.level)
                break
            if s["round"] > t.level:
                break
            if self.step == "page":
                for part in self._by_page(t.pages, rows):
                    self._take(part)
                    if s["page"] != int(t.pages[rows].max()):
                        yield self._bracket(began, within=True)
                        began = time.monotonic()
                s["page"] = None
            elif len(rows):
                self._take(rows)
            yield self._bracket(began)
        while s["round"] < self.tree.levels or s["page"] is not None:
            began, level = time.monotonic(), s["round"] + (s["page"] is None)
            if s["sums"]["p_c"]:
                pairs = self._level(level)
                if self.step == "page":
                    s["round"] = level
                    found = totals(pairs.where(F.col("page_no") > (-1 if s["page"] is None else s["page"])), ("page_no",))
                    for row in found.orderBy("page_no").toLocalIterator():
                        self._absorb(row)
                        s["page"], s["pages"] = row["page_no"], s["pages"] + bool(row["seen"])
                        yield self._bracket(began, within=True)
                        began = time.monotonic()
                    s["page"] = None
                else:
                    row = totals(pairs).first()
                    if row:
                        self._absorb(row)
            s["round"], s["page"] = level, None
            yield self._bracket(began)

    def until(self, stop: Stop, seconds: float | None = None) -> Iterator[Bracket]:
        """Brackets until stop holds. seconds: a running round is cancelled then; the state is that of the last bracket."""
        if self.state["sums"]["p_c"] == 0 and self.state["round"] >= self.tree.levels:
            return
        cut_off = threading.Event()

        def cancel() -> None:
            cut_off.set()
            self.spark.interruptTag(self.tag)

        timer = threading.Timer(seconds, cancel) if seconds is not None else None
        self.spark.addTag(self.tag)
        if timer:
            timer.start()
        try:
            for b in self._steps():
                yield b
                if stop(b) or cut_off.is_set():
                    return
        except Exception:
            if not cut_off.is_set():
                raise
        finally:
            if timer:
                timer.cancel()
            self.spark.removeTag(self.tag)

    def interrupt(self) -> None:
        """Cancel the running round from another thread."""
        self.spark.interruptTag(self.tag)


def answer(tree: SummaryTree, box: list[tuple[int, int]], agg: Aggregate, stop: Stop | None = None, **how: str) -> Iterator[Bracket]:
    """Brackets of one box until the stop rule holds (exact by default)."""
    return Answer(tree, box, agg, **how).until(stop or at_exact())


def resume(tree: SummaryTree, box: list[tuple[int, int]], agg: Aggregate, state: dict, stop: Stop | None = None, **how: str) -> Iterator[Bracket]:
    """Go on from an interrupted answer's state."""
    return Answer(tree, box, agg, dict(state), **how).until(stop or at_exact())


__all__ = ["Answer", "answer", "pinned", "resume"]
