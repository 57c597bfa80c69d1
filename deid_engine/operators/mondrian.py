"""Multidimensional recoding by greedy median splits, level by level over weighted cells.

Rows are first compressed to distinct quasi-identifier tuples with counts (and sensitive values, where a
diversity principle is on). Regions do not influence each other, so all regions of one depth are split by one
job: value histograms per region and attribute give lower weighted medians; candidate cuts are checked; the
allowable one of widest normalised range wins (declared order breaks ties). Regions of at most `local_cells`
cells are finished whole inside one task; the result is the same at any setting of it. Rounds go on until every
region is settled: each either splits or becomes a leaf.

`recode_single` cuts each attribute once for the whole table. `recode_by_hierarchy` splits attributes that have a generalisation hierarchy into the children of the lowest node
that covers the region, instead of at a median.

Defined results: a null quasi-identifier is one more value, ordered below all others (one unit below the least); a
null sensitive value is one more value; an empty table, or one that fails the principle as a whole, has no groups
(all its rows are to be suppressed); repeated rows count each; other columns are ignored by `recode`, and `publish`
keeps them, those that bear one of its own names under that name with `_input` after it.
"""

from __future__ import annotations

from dataclasses import dataclass

import numpy as np
import pandas as pd
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql.window import Window

from deid_engine.operators.hierarchy import Hierarchy
from deid_engine.session import materialize, ship_package

#: Stands for a null sensitive value.
NO_VALUE = "\x00"


@dataclass(frozen=True)
class Principle:
    """k records and l distinct sensitive values at least; entropy: effective number of values; recursive (c, l): the
    most frequent value below c times all from the l-th on; t: distance of the values' shares from the table's."""

    k: int = 2
    distinct_l: int = 1
    entropy_l: float = 0.0
    recursive: tuple[float, int] | None = None
    t: float | None = None

    def holds(self, by_value: np.ndarray, shares: np.ndarray | None = None) -> bool:
        total, some = by_value.sum(), by_value > 0
        if total < self.k or some.sum() < self.distinct_l:
            return False
        p = by_value[some] / total
        if self.entropy_l > 1 and float(-(p * np.log(p)).sum()) < np.log(self.entropy_l) - 1e-9:
            return False
        if self.recursive:
            c = np.sort(by_value[some])[::-1]
            if c[0] >= self.recursive[0] * c[self.recursive[1] - 1 :].sum():
                return False
        return self.t is None or float(np.abs(p - shares[some]).sum() + 1 - shares[some].sum()) / 2 <= self.t + 1e-9

    def check(self) -> Column:
        """The same over rows (c, q) of one group's sensitive values: their counts, and their shares in the table."""
        total = F.sum("c")
        ok = (total >= self.k) & (F.count("*") >= self.distinct_l)
        if self.entropy_l > 1:
            ok = ok & (F.log(total) - F.sum(F.col("c") * F.log("c")) / total >= float(np.log(self.entropy_l)) - 1e-9)
        if self.recursive:
            counts = F.sort_array(F.collect_list("c"), asc=False)
            tail = F.aggregate(F.slice(counts, self.recursive[1], F.greatest(F.size(counts), F.lit(1))), F.lit(0).cast("long"), lambda a, x: a + x)
            ok = ok & (F.get(counts, 0) < self.recursive[0] * tail)
        if self.t is not None:
            ok = ok & (self._distance(total) <= self.t + 1e-9)
        return ok

    @staticmethod
    def _distance(total: Column) -> Column:
        pairs = F.collect_list(F.struct("c", "q"))  # one entry a sensitive value
        n = total.cast("double")
        none = F.struct(F.lit(0.0).alias("d"), F.lit(0.0).alias("s"))
        step = lambda a, x: F.struct((a["d"] + F.abs(x["c"] / n - x["q"])).alias("d"), (a["s"] + x["q"]).alias("s"))
        return F.aggregate(pairs, none, step, lambda a: a["d"] + 1 - a["s"]) / 2


def _cells(df: DataFrame, qi: list[Column], names: list[str], sensitive: str | None, shares: bool) -> DataFrame:
    """Distinct tuples with counts; q: the share of the sensitive value in the whole table (1 where it is not asked for)."""
    sa = F.coalesce(F.col(sensitive).cast("string"), F.lit(NO_VALUE)) if sensitive else F.lit("")
    cells = df.select(*(c.alias(n) for c, n in zip(qi, names, strict=True)), sa.alias("sa")).groupBy(*names, "sa").agg(F.count("*").alias("cnt"))
    if not shares:
        return materialize(cells.withColumn("q", F.lit(1.0)))
    cells = materialize(cells)
    by_value = cells.groupBy("sa").agg(F.sum("cnt").alias("c"))
    total = by_value.agg(F.sum("c").alias("n"))  # one row
    return materialize(cells.join(by_value.join(F.broadcast(total)).select("sa", (F.col("c") / F.col("n")).alias("q")), "sa"))


def _whole_table_holds(cells: DataFrame, principle: Principle) -> bool:
    got = cells.groupBy("sa").agg(F.sum("cnt").alias("c"), F.first("q").alias("q")).agg(principle.check().alias("ok"), F.count("*").alias("n")).first()
    return bool(got["n"] and got["ok"])


def split_local(q: np.ndarray, sa: np.ndarray, cnt: np.ndarray, span: np.ndarray, principle: Principle, cut_rule: str, share: np.ndarray | None = None) -> list[np.ndarray]:
    """Leaves (arrays of cell positions) of one region."""
    leaves, todo = [], [np.arange(len(q))]
    n_sa = int(sa.max()) + 1 if len(sa) else 1
    shares = np.zeros(n_sa)
    if share is not None:
        shares[sa] = share
    while todo:
        at = todo.pop()
        lo, hi = q[at].min(axis=0), q[at].max(axis=0)
        width = np.where(span > 0, (hi - lo) / np.where(span > 0, span, 1), 0)
        done = False
        for j in np.argsort(-width, kind="stable"):
            if hi[j] == lo[j]:
                continue
            order = np.argsort(q[at, j], kind="stable")
            v, c = q[at[order], j], np.cumsum(cnt[at[order]])
            cut = v[np.searchsorted(2 * c, c[-1])]
            if cut == hi[j] and cut_rule == "predecessor":
                cut = v[v < cut].max()
            left = q[at, j] <= cut
            sides = (at[left], at[~left])
            if all(len(s) and principle.holds(np.bincount(sa[s], weights=cnt[s], minlength=n_sa), shares) for s in sides):
                todo.extend(sides)
                done = True
                break
        if not done:
            leaves.append(at)
    return leaves


AUDIT = "round int, region string, attr string, width double, cut double, lo double, hi double, verdict string"


def recode(df: DataFrame, qi: list[str], principle: Principle, sensitive: str | None = None, cut_rule: str = "predecessor", local_cells: int = 50_000, audit: list | None = None) -> DataFrame:
    """(qi..., group) for every distinct quasi-identifier tuple of df; qi are numeric columns.

    audit gets one DataFrame per round of AUDIT: each candidate cut of each region that was split by a job, with its
    attribute, normalised range, median and bounds, and its verdict (chosen, allowed, or what stood against it).
    """
    spark = df.sparkSession
    ship_package(spark)
    names = [f"q{i}" for i in range(len(qi))]
    raw = _cells(df, [F.col(c).cast("double") for c in qi], names, sensitive, principle.t is not None)
    least = raw.agg(*(F.min(c).alias(c) for c in names)).first()
    below = {c: float(least[c]) - 1 if least[c] is not None else 0.0 for c in names}
    cells = raw.select(*(F.coalesce(c, F.lit(below[c])).alias(c) for c in names), "sa", "cnt", "q", F.lit("1").alias("region"))
    schema = ", ".join(f"`{c}` double" for c in names) + ", `group` string"
    if not _whole_table_holds(cells, principle):
        return _named(spark.createDataFrame([], schema), qi, names, below)
    spans = cells.agg(*((F.max(c) - F.min(c)).alias(c) for c in names), F.count("*").alias("cells")).first()
    width = {c: float(spans[c]) for c in names}

    big = cells.withColumn("cells", F.lit(int(spans["cells"])).cast("long"))
    small, leaves, rnd = [], [], 0
    while True:
        small.append(big.where(F.col("cells") <= local_cells).drop("cells"))
        big = big.where(F.col("cells") > local_cells)
        if big.isEmpty():
            break
        tried = candidate_cuts(big, names, width, principle, cut_rule)
        if audit is not None:
            tried = materialize(tried)
            audit.append(_audited(tried, rnd, dict(zip(names, qi, strict=True))))
        best = tried.where("ok").groupBy("region").agg(F.min(F.struct((-F.col("width")).alias("w"), "ord", "attr", "cut", "left_cells", "right_cells")).alias("b")).select("region", "b.attr", "b.cut", "b.left_cells", "b.right_cells")
        value = F.lit(None).cast("double")
        for c in names:
            value = F.when(F.col("attr") == c, F.col(c)).otherwise(value)
        goes_left = value <= F.col("cut")
        path = F.when(F.col("attr").isNull(), F.concat("region", F.lit("!"))).otherwise(F.concat("region", F.when(goes_left, F.lit("0")).otherwise(F.lit("1"))))
        # a region without an allowable cut is a leaf, and leaves the rounds
        size = F.when(F.col("attr").isNull(), F.lit(None).cast("long")).when(goes_left, F.col("left_cells")).otherwise(F.col("right_cells"))
        moved = materialize(big.drop("cells").join(best, "region", "left").select(*names, "sa", "cnt", "q", path.alias("region"), size.alias("cells")))
        leaves.append(moved.where("cells IS NULL").select(*names, F.col("region").alias("group")))
        big, rnd = moved.where("cells IS NOT NULL"), rnd + 1
    span = np.array([width[c] for c in names])

    def finish(pdf: pd.DataFrame) -> pd.DataFrame:
        q = pdf[names].to_numpy(dtype=float)
        codes = pd.factorize(pdf["sa"], sort=True)[0]
        group = np.empty(len(pdf), dtype=object)
        for n, at in enumerate(split_local(q, codes, pdf["cnt"].to_numpy(dtype=float), span, principle, cut_rule, pdf["q"].to_numpy(dtype=float))):
            group[at] = f"{pdf['region'].iloc[0]}.{n}"
        return pdf.assign(group=group)[[*names, "group"]]

    every = small[0]
    for part in small[1:]:
        every = every.unionByName(part)
    out = every.groupBy("region").applyInPandas(finish, schema)
    for part in leaves:
        out = out.unionByName(part)
    return _named(out.distinct(), qi, names, below)


def _named(groups: DataFrame, qi: list[str], names: list[str], below: dict[str, float]) -> DataFrame:
    """Groups under the attributes' names, null again where a value stood for it."""
    return groups.select(*(F.when(F.col(n) != below[n], F.col(n)).alias(c) for c, n in zip(qi, names, strict=True)), "group")


def _audited(tried: DataFrame, rnd: int, of: dict[str, str]) -> DataFrame:
    best = tried.where("ok").groupBy("region").agg(F.min(F.struct((-F.col("width")).alias("w"), "ord")).alias("b")).select(F.col("region").alias("_region"), F.col("b.ord").alias("_ord"))
    attr = F.lit(None).cast("string")
    for n, c in of.items():
        attr = F.when(F.col("attr") == n, F.lit(c)).otherwise(attr)
    verdict = F.when(~F.col("ok"), "fails the principle").when(F.col("_ord") == F.col("ord"), "chosen").otherwise("allowed")
    return tried.join(best, F.col("region") == F.col("_region"), "left").select(F.lit(rnd).alias("round"), "region", attr.alias("attr"), "width", "cut", "lo", "hi", verdict.alias("verdict"))


def candidate_cuts(cells: DataFrame, qi: list[str], width: dict[str, float], principle: Principle, cut_rule: str) -> DataFrame:
    """(region, ord, attr, cut, lo, hi, width, ok, left_cells, right_cells) of each attribute that varies in a region."""
    stacked = cells.select("region", "sa", "cnt", "q", F.explode(F.array(*(F.struct(F.lit(i).alias("ord"), F.lit(c).alias("attr"), F.col(c).alias("v")) for i, c in enumerate(qi)))).alias("s")).select("region", "sa", "cnt", "q", "s.*")
    hist = stacked.groupBy("region", "ord", "attr", "v").agg(F.sum("cnt").alias("cnt"))
    per = Window.partitionBy("region", "ord", "attr")
    run = hist.withColumn("cum", F.sum("cnt").over(per.orderBy("v"))).withColumn("n", F.sum("cnt").over(per)).withColumn("hi", F.max("v").over(per)).withColumn("lo", F.min("v").over(per))
    median = F.min(F.when(2 * F.col("cum") >= F.col("n"), F.col("v")))
    below = F.max(F.when(F.col("v") < F.col("hi"), F.col("v")))
    cut = F.when((median == F.max("hi")) & F.lit(cut_rule == "predecessor"), below).otherwise(median)
    cuts = run.groupBy("region", "ord", "attr").agg(cut.alias("cut"), F.max("hi").alias("hi"), F.min("lo").alias("lo")).where("hi > lo")
    sides = stacked.join(cuts, ["region", "ord", "attr"]).withColumn("side", (F.col("v") > F.col("cut")).cast("int"))
    by_value = sides.groupBy("region", "ord", "attr", "cut", "hi", "lo", "side", "sa").agg(F.sum("cnt").alias("c"), F.max("q").alias("q"), F.count("*").alias("cells"))
    each = by_value.groupBy("region", "ord", "attr", "cut", "hi", "lo", "side").agg(principle.check().alias("ok"), F.sum("cells").alias("cells"))
    count = lambda s: F.max(F.when(F.col("side") == s, F.col("cells")))
    both = each.groupBy("region", "ord", "attr", "cut", "hi", "lo").agg(((F.count("*") == 2) & F.bool_and("ok")).alias("ok"), count(0).alias("left_cells"), count(1).alias("right_cells"))
    share = F.lit(0.0)
    for c in qi:
        share = F.when(F.col("attr") == c, (F.col("hi") - F.col("lo")) / F.lit(width[c] or 1.0)).otherwise(share)
    return both.withColumn("width", share)


def recode_by_hierarchy(df: DataFrame, qi: list[str], hierarchies: dict[str, Hierarchy], principle: Principle, sensitive: str | None = None, cut_rule: str = "predecessor") -> DataFrame:
    """(qi..., group) where the attributes named in hierarchies split into the children of the lowest node that covers
    a region, if every child that is not empty meets the principle; the others are cut at their median.

    The range of an attribute with a hierarchy is the level of that node over the hierarchy's height. All regions of
    one depth are one job over cells; null is a value of its own below the root.
    """
    if any(h.kind == "taxonomy" for h in hierarchies.values()):
        raise ValueError("give a taxonomy's levels as prefixes, bands or dates of the attribute itself")
    values = [F.col(c).cast("string") if c in hierarchies else F.col(c).cast("double") for c in qi]
    names = [f"q{i}" for i in range(len(qi))]
    cells = _cells(df, values, names, sensitive, principle.t is not None)
    plain = [n for n, c in zip(names, qi, strict=True) if c not in hierarchies]
    least = cells.agg(F.lit(0).alias("none"), *(F.min(c).alias(c) for c in plain)).first()
    below = {c: float(least[c]) - 1 if least[c] is not None else 0.0 for c in plain}
    if not _whole_table_holds(cells, principle):
        return cells.select(*(F.col(n).alias(c) for n, c in zip(names, qi, strict=True)), F.lit("").alias("group")).limit(0)
    levels = {}
    for n, c in zip(names, qi, strict=True):
        if c in hierarchies:
            h = hierarchies[c]
            levels[n] = [F.coalesce(h.renamed(n).column(x), F.lit(NO_VALUE)) for x in range(h.height)]
    work = cells.select("sa", "cnt", "q", F.lit("1").alias("region"), *(F.coalesce(n, F.lit(below[n])).alias(n) for n in plain), *(v.alias(f"{n}_{x}") for n, vs in levels.items() for x, v in enumerate(vs)))
    spans = work.agg(F.lit(0).alias("none"), *((F.max(c) - F.min(c)).alias(c) for c in plain)).first()
    width = {c: float(spans[c]) for c in plain}
    work, done = materialize(work), []
    keep = [*plain, *(f"{n}_{x}" for n, vs in levels.items() for x in range(len(vs)))]
    while not work.isEmpty():
        # per region and attribute with a hierarchy: the least level at which it has one value, if any lies above that
        same = [F.min(f"{n}_{x}").eqNullSafe(F.max(f"{n}_{x}")).alias(f"{n}_{x}_one") for n, vs in levels.items() for x in range(len(vs))]
        tops = work.groupBy("region").agg(*same)
        top = {n: F.coalesce(*(F.when(F.col(f"{n}_{x}_one"), F.lit(x)) for x in range(len(vs))), F.lit(len(vs))) for n, vs in levels.items()}
        marked = work.join(tops.select("region", *(c.alias(f"{n}_top") for n, c in top.items())), "region")
        options = []
        for i, n in enumerate(names):
            if n in levels:
                vs = levels[n]
                child = F.coalesce(*(F.when(F.col(f"{n}_top") == x + 1, F.col(f"{n}_{x}")) for x in range(len(vs))))
                options.append(F.when(F.col(f"{n}_top") > 0, F.struct(F.lit(i).alias("ord"), (F.col(f"{n}_top") / F.lit(float(len(vs)))).alias("width"), child.alias("child"))))
        cuts = candidate_cuts(work, plain, width, principle, cut_rule).select("region", F.col("attr").alias("cut_attr"), "cut", F.col("width").alias("cut_width")) if plain else None
        by_child = marked.select("region", "sa", "cnt", "q", F.explode(F.array_compact(F.array(*options))).alias("o")).select("region", "sa", "cnt", "q", "o.*") if options else None
        if cuts is not None:
            value, ord_ = F.lit(None).cast("double"), F.lit(None).cast("int")
            for n in plain:
                value, ord_ = F.when(F.col("cut_attr") == n, F.col(n)).otherwise(value), F.when(F.col("cut_attr") == n, F.lit(names.index(n))).otherwise(ord_)
            side = F.when(value <= F.col("cut"), F.lit("0")).otherwise(F.lit("1"))
            halves = work.join(cuts, "region").select("region", "sa", "cnt", "q", ord_.alias("ord"), F.col("cut_width").alias("width"), side.alias("child"))
            by_child = halves if by_child is None else by_child.unionByName(halves)
        counts = by_child.groupBy("region", "ord", "width", "child", "sa").agg(F.sum("cnt").alias("c"), F.max("q").alias("q"))
        each = counts.groupBy("region", "ord", "width", "child").agg(principle.check().alias("ok"))
        allowed = each.groupBy("region", "ord", "width").agg(F.bool_and("ok").alias("ok"), F.count("*").alias("n")).where("ok AND n > 1")
        best = allowed.groupBy("region").agg(F.min(F.struct((-F.col("width")).alias("w"), "ord")).alias("b")).select("region", F.col("b.ord").alias("best"))
        joined = marked.join(best, "region", "left")
        if cuts is not None:
            chosen = F.lit(None).cast("int")
            for n in plain:
                chosen = F.when(F.col("cut_attr") == n, F.lit(names.index(n))).otherwise(chosen)
            joined = joined.join(cuts.select(F.col("region").alias("cut_region"), chosen.alias("cut_ord"), "cut"), (F.col("region") == F.col("cut_region")) & (F.col("best") == F.col("cut_ord")), "left")
        child = F.lit(None).cast("string")
        for i, n in enumerate(names):
            if n in levels:
                new = F.coalesce(*(F.when(F.col(f"{n}_top") == x + 1, F.col(f"{n}_{x}")) for x in range(len(levels[n]))))
            else:
                new = F.when(F.col(n) <= F.col("cut"), F.lit("0")).otherwise(F.lit("1"))
            child = F.when(F.col("best") == i, new).otherwise(child)
        path = F.when(F.col("best").isNull(), F.concat("region", F.lit("!"))).otherwise(F.concat_ws("/", "region", child))
        moved = materialize(joined.select("sa", "cnt", "q", path.alias("region"), F.col("best").isNull().alias("leaf"), *keep))
        done.append(moved.where("leaf"))
        work = moved.where("NOT leaf").drop("leaf")
    out = done[0]
    for part in done[1:]:
        out = out.unionByName(part)
    back = [F.when(F.col(n) != below[n], F.col(n)).alias(c) if n in below else F.nullif(F.col(f"{n}_0"), F.lit(NO_VALUE)).alias(c) for n, c in zip(names, qi, strict=True)]
    return out.select(*back, F.col("region").alias("group")).distinct()


def single_cuts_local(q: np.ndarray, sa: np.ndarray, cnt: np.ndarray, share: np.ndarray, principle: Principle, cut_rule: str) -> list[list[float]]:
    """The cuts that recode_single makes, of each attribute, over cells in memory.

    box: the box of each cell. An offer changes only the boxes that its interval meets, so only these are checked again.
    """
    span, cuts = np.ptp(q, axis=0), [[] for _ in range(q.shape[1])]
    shares = np.zeros(int(sa.max()) + 1)
    shares[sa] = share
    plain = principle.distinct_l <= 1 and principle.entropy_l <= 1 and not principle.recursive and principle.t is None
    monotone = principle.entropy_l <= 1 and not principle.recursive and principle.t is None
    failed: set[tuple[int, float]] = set()
    box = np.zeros(len(q), dtype=np.int64)
    values = []
    for j in range(q.shape[1]):
        v, code = np.unique(q[:, j], return_inverse=True)
        values.append((v, np.bincount(code, weights=cnt)))

    def holds(at: np.ndarray, right: np.ndarray) -> bool:
        part, side = np.unique(box[at] * 2 + right, return_inverse=True)
        if plain:
            return bool(np.bincount(side, weights=cnt[at]).min() >= principle.k)
        order = np.argsort(side, kind="stable")
        return all(principle.holds(np.bincount(sa[x], weights=cnt[x], minlength=len(shares)), shares) for x in np.split(at[order], np.cumsum(np.bincount(side))[:-1]))

    while True:
        offers = []
        for j, (v, c) in enumerate(values):
            edges = np.concatenate([[0], np.searchsorted(v, cuts[j], side="right"), [len(v)]])
            for lo, hi in zip(edges[:-1], edges[1:], strict=True):
                if hi - lo < 2:
                    continue
                run = np.cumsum(c[lo:hi])
                m = int(np.searchsorted(2 * run, run[-1]))
                m = hi - lo - 2 if m == hi - lo - 1 and cut_rule == "predecessor" else m
                if m < hi - lo - 1 and (j, v[lo + m]) not in failed:
                    offers.append((-(v[hi - 1] - v[lo]) / (span[j] or 1.0), j, v[lo + m], v[lo], v[hi - 1]))
        for _, j, cut, lo, hi in sorted(offers):
            at = np.flatnonzero((q[:, j] >= lo) & (q[:, j] <= hi))
            right = q[at, j] > cut
            if holds(at, right):
                cuts[j] = sorted([*cuts[j], float(cut)])
                box[at] = box[at] * 2 + right
                rest = np.ones(len(q), dtype=bool)
                rest[at] = False
                box[rest] *= 2
                box = np.unique(box, return_inverse=True)[1].astype(np.int64)
                break
            if monotone:
                failed.add((j, cut))
        else:
            return cuts


def recode_single(df: DataFrame, qi: list[str], principle: Principle, sensitive: str | None = None, cut_rule: str = "predecessor", local_cells: int = 1_000_000) -> DataFrame:
    """(qi..., group) of single-dimensional recoding: each numeric attribute has one set of cuts for the whole table.

    Every interval of an attribute offers a cut at its lower weighted median. Each round tries all offers, one job over
    cells, and makes the one of widest normalised range after which every group still meets the principle; rounds end
    when none does. An offer that failed is not tried again where more cuts cannot help (all principles but entropy,
    recursive and t). The cuts and one offer an interval reach the driver; there are at most rows / k groups.
    Tables of at most local_cells cells have all rounds in one task; the cuts are the same at any setting of it.
    """
    names = [f"q{i}" for i in range(len(qi))]
    raw = _cells(df, [F.col(c).cast("double") for c in qi], names, sensitive, principle.t is not None)
    schema = ", ".join(f"`{c}` double" for c in names) + ", `group` string"
    least = raw.agg(*(F.min(c).alias(c) for c in names)).first()
    below = {c: float(least[c]) - 1 if least[c] is not None else 0.0 for c in names}
    if not _whole_table_holds(raw, principle):
        return _named(df.sparkSession.createDataFrame([], schema), qi, names, below)
    cells = materialize(raw.select(*(F.coalesce(c, F.lit(below[c])).alias(c) for c in names), "sa", "cnt", "q"))
    spans = cells.agg(*((F.max(c) - F.min(c)).alias(c) for c in names), F.count("*").alias("cells")).first()
    place = lambda v, at: F.size(F.filter(F.lit(at), lambda x: x < v)) if at else F.lit(0)
    group = lambda cuts: F.concat_ws(".", *(place(F.col(c), cuts[c]).cast("string") for c in names))
    if spans["cells"] <= local_cells:
        ship_package(df.sparkSession)

        def whole(pdf: pd.DataFrame) -> pd.DataFrame:
            found = single_cuts_local(pdf[names].to_numpy(dtype=float), pd.factorize(pdf["sa"], sort=True)[0], pdf["cnt"].to_numpy(dtype=float), pdf["q"].to_numpy(dtype=float), principle, cut_rule)
            return pd.DataFrame([(n, x) for n, at in zip(names, found, strict=True) for x in at], columns=["attr", "cut"])

        made = cells.groupBy().applyInPandas(whole, "attr string, cut double").collect()  # the cuts
        return _named(cells.select(*names, group({c: sorted(r["cut"] for r in made if r["attr"] == c) for c in names}).alias("group")).distinct(), qi, names, below)
    cuts: dict[str, list[float]] = {c: [] for c in names}
    monotone = principle.entropy_l <= 1 and not principle.recursive and principle.t is None
    failed: set[tuple[str, float]] = set()
    stacked = cells.select("cnt", F.explode(F.array(*(F.struct(F.lit(i).alias("i"), F.col(c).alias("v")) for i, c in enumerate(names)))).alias("s"))
    hist = materialize(stacked.groupBy("s.i", "s.v").agg(F.sum("cnt").alias("cnt")))
    per = Window.partitionBy("i", "part")
    while True:
        part = F.lit(0)
        for i, c in enumerate(names):
            part = F.when(F.col("i") == i, place(F.col("v"), cuts[c])).otherwise(part)
        run = hist.withColumn("part", part).withColumn("cum", F.sum("cnt").over(per.orderBy("v"))).withColumn("n", F.sum("cnt").over(per)).withColumn("hi", F.max("v").over(per))
        median = F.min(F.when(2 * F.col("cum") >= F.col("n"), F.col("v")))
        before = F.max(F.when(F.col("v") < F.col("hi"), F.col("v")))
        cut = F.when((median == F.max("hi")) & F.lit(cut_rule == "predecessor"), before).otherwise(median)
        every = run.groupBy("i", "part").agg(cut.alias("cut"), F.min("v").alias("lo"), F.max("hi").alias("hi")).where("hi > lo AND cut < hi")
        tried = [(-(r["hi"] - r["lo"]) / (float(spans[r["i"]]) or 1.0), r["i"], r["cut"]) for r in every.collect()]
        tried = sorted(x for x in tried if (names[x[1]], x[2]) not in failed)
        if not tried:
            break
        keys = []
        for n, (_, i, at) in enumerate(tried):
            where = [place(F.col(c), sorted([*cuts[c], at]) if c == names[i] else cuts[c]) for c in names]
            keys.append(F.struct(F.lit(n).alias("offer"), F.array(*where).alias("box")))
        counts = cells.select("sa", "cnt", "q", F.explode(F.array(*keys)).alias("o")).groupBy("o.offer", "o.box", "sa").agg(F.sum("cnt").alias("c"), F.max("q").alias("q"))
        good = counts.groupBy("offer", "box").agg(principle.check().alias("ok")).groupBy("offer").agg(F.bool_and("ok").alias("ok"))
        allowed = {r["offer"] for r in good.where("ok").collect()}  # one row an offer
        if monotone:
            failed |= {(names[i], at) for n, (_, i, at) in enumerate(tried) if n not in allowed}
        if not allowed:
            break
        _, i, at = tried[min(allowed)]
        cuts[names[i]] = sorted([*cuts[names[i]], at])
    return _named(cells.select(*names, group(cuts).alias("group")).distinct(), qi, names, below)


def publish(df: DataFrame, qi: list[str], groups: DataFrame) -> DataFrame:
    """df with its group and the observed bounds (<attr>_lo, <attr>_hi, of values that are not null) and size of the group."""
    added = ["group", "group_size", *(f"{c}_{n}" for c in qi for n in ("lo", "hi"))]
    kind = {f.name: f.dataType for f in groups.schema}
    key = F.struct(*(F.col(c).cast(kind[c]).alias(f"q{i}") for i, c in enumerate(qi)))
    keyed = df.select(F.struct(*(F.col(c).alias(f"{c}_input" if c in added else c) for c in df.columns)).alias("row"), key.alias("key"))
    named = groups.select(F.struct(*(F.col(c).alias(f"q{i}") for i, c in enumerate(qi))).alias("key"), "group")
    joined = keyed.join(named, keyed["key"].eqNullSafe(named["key"])).select("row", keyed["key"], "group")
    bounds = joined.groupBy("group").agg(F.count("*").alias("group_size"), *(f(F.col("key")[f"q{i}"]).alias(f"{c}_{n}") for i, c in enumerate(qi) for f, n in ((F.min, "lo"), (F.max, "hi"))))
    return joined.join(bounds, "group").select("group", "row.*", *added[1:])


def group_bounds(df: DataFrame, qi: list[str], groups: DataFrame) -> DataFrame:
    """One row per group: bounds of each attribute and the number of rows."""
    kind = {f.name: f.dataType for f in groups.schema}
    sized = df.select(*(F.col(c).cast(kind[c]).alias(c) for c in qi)).groupBy(*qi).agg(F.count("*").alias("n"))
    same = F.lit(True)
    for c in qi:
        same = same & sized[c].eqNullSafe(groups[c])
    joined = sized.join(groups, same).select("group", "n", *(sized[c] for c in qi))
    long = lambda f, c: f(c).cast("long") if kind[c].typeName() == "double" else f(c)
    return joined.groupBy("group").agg(*(long(f, c).alias(f"{c}_{n}") for c in qi for f, n in ((F.min, "lo"), (F.max, "hi"))), F.sum("n").alias("n")).drop("group")


def recursive_sql(source: str, qi: list[str], k: int, l_distinct: int = 1, rounds: int = 14, cut_rule: str = "predecessor", by_row: bool = False, having: str = "", entity: str = "") -> str:
    """The same splits as a chain of DuckDB subqueries over source(qi..., sa), for checking.

    having: a further condition on the counts c and table shares q of the sensitive values of one side, of which h is
    the list of counts in descending order. entity: a column of source; the result is then (entity, g).
    """
    cols = ", ".join(qi)
    also = f", {entity}" if entity else ""
    ctes = [f"p0 AS MATERIALIZED (SELECT {cols}, sa{also}, '1' AS g FROM ({source}) src)", "dom AS MATERIALIZED (SELECT " + ", ".join(f"max({c}) - min({c}) AS w{i}" for i, c in enumerate(qi)) + " FROM p0)"]
    for r in range(rounds):
        parts = []
        for i, c in enumerate(qi):
            parts.append(f"SELECT p{r}.g, {i} AS j, quantile_disc({c}, 0.5) AS med, max({c}) AS hi, min({c}) AS lo, (max({c}) - min({c})) / CAST((SELECT w{i} FROM dom) AS DOUBLE) AS width FROM p{r} GROUP BY p{r}.g")
        ctes.append(f"m{r} AS MATERIALIZED ({' UNION ALL '.join(parts)})")
        value = "CASE j " + " ".join(f"WHEN {i} THEN {c}" for i, c in enumerate(qi)) + " END"
        if cut_rule == "predecessor":
            ctes.append(f"c{r} AS MATERIALIZED (SELECT m.g, j, width, CASE WHEN med = hi THEN max(CASE WHEN {value} < hi THEN {value} END) ELSE med END AS cut FROM m{r} m JOIN p{r} p ON p.g = m.g WHERE hi > lo GROUP BY m.g, j, width, med, hi)")
        else:
            ctes.append(f"c{r} AS MATERIALIZED (SELECT g, j, width, med AS cut FROM m{r} WHERE hi > lo)")
        if having:
            ctes.append(f"v{r} AS MATERIALIZED (SELECT c.g, j, width, cut, {value} <= cut AS side, p.sa, count(*) AS c FROM c{r} c JOIN p{r} p ON p.g = c.g GROUP BY ALL)")
            shares = "(SELECT sa AS qs, count(*) / CAST((SELECT count(*) FROM p0) AS DOUBLE) AS q FROM p0 GROUP BY 1)"
            sides = f"SELECT g, j, width, cut, side FROM (SELECT *, sum(c) OVER (PARTITION BY g, j, side) AS n FROM v{r} JOIN {shares} ON sa = qs) GROUP BY g, j, width, cut, side HAVING sum(c) >= {k} AND count(*) >= {l_distinct} AND {having}"
            ctes.append(f"a{r} AS MATERIALIZED (SELECT g, j, width, cut FROM ({sides}) GROUP BY ALL HAVING count(*) = 2)")
        else:
            per_side = " AND ".join(f"count(*) FILTER (WHERE {value} {op} cut) >= {k} AND count(DISTINCT sa) FILTER (WHERE {value} {op} cut) >= {l_distinct}" for op in ("<=", ">"))
            ctes.append(f"a{r} AS MATERIALIZED (SELECT c.g, j, width, cut FROM c{r} c JOIN p{r} p ON p.g = c.g GROUP BY c.g, j, width, cut HAVING {per_side})")
        ctes.append(f"b{r} AS MATERIALIZED (SELECT g, j, cut FROM (SELECT *, row_number() OVER (PARTITION BY g ORDER BY width DESC, j) AS rn FROM a{r}) WHERE rn = 1)")
        ctes.append(f"p{r + 1} AS MATERIALIZED (SELECT {', '.join('p.' + c for c in qi)}, sa{also}, CASE WHEN b.g IS NULL THEN p.g WHEN {value} <= cut THEN p.g || '0' ELSE p.g || '1' END AS g FROM p{r} p LEFT JOIN b{r} b ON p.g = b.g)")
    if entity:
        return f"WITH {', '.join(ctes)} SELECT {entity}, g FROM p{rounds}"
    if by_row:
        bounds = ", ".join(f"CAST(min({c}) OVER (PARTITION BY g) AS BIGINT) AS {c}_lo, CAST(max({c}) OVER (PARTITION BY g) AS BIGINT) AS {c}_hi" for c in qi)
        return f"WITH {', '.join(ctes)} SELECT {bounds}, sa FROM p{rounds}"
    bounds = ", ".join(f"CAST(min({c}) AS BIGINT) AS {c}_lo, CAST(max({c}) AS BIGINT) AS {c}_hi" for c in qi)
    return f"WITH {', '.join(ctes)} SELECT {bounds}, count(*) AS n FROM p{rounds} GROUP BY g"
