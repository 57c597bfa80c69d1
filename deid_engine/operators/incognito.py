"""All full-domain generalisations that meet a principle, by subsets of growing size.

Rows are compressed once to the finest cuboid; every later count is rolled up from it. Phase i looks at sets of i
attributes: nodes whose smaller projections all passed, stratum by stratum of total height, one job a stratum for all
sets of that size. A
passing node marks its generalisations. Where tuples may be suppressed, marking and the subset test are only used
for principles that stay met under generalisation with suppression (record counts and distinct values).

Defined results: a null attribute generalises to null below the top and groups with its like; a null sensitive value is
one more value; without rows every node passes; repeated rows count each; other columns are kept by `apply_node`.
"""

from __future__ import annotations

from dataclasses import dataclass, field
from itertools import combinations, product

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from deid_engine.operators.hierarchy import Hierarchy
from deid_engine.operators.mondrian import NO_VALUE, Principle
from deid_engine.session import materialize

Node = tuple[tuple[int, int], ...]  # (attribute number, level), ascending attribute numbers


@dataclass(frozen=True)
class Requirement:
    k: int = 2
    distinct_l: int = 1
    entropy_l: float = 0.0
    max_suppress: int = 0
    recursive: tuple[float, int] | None = None

    @property
    def monotone(self) -> bool:
        return self.max_suppress == 0 or (self.entropy_l <= 1 and not self.recursive)

    @property
    def principle(self) -> Principle:
        return Principle(self.k, self.distinct_l, self.entropy_l, self.recursive)


@dataclass
class LatticeResult:
    """Passing nodes over all attributes (levels in attribute order), and an audit of what was evaluated."""

    passing: list[tuple[int, ...]]
    audit: list[dict] = field(default_factory=list)

    def minimal(self) -> list[tuple[int, ...]]:
        return [n for n in self.passing if not any(m != n and all(a <= b for a, b in zip(m, n, strict=True)) for m in self.passing)]

    def choose(self, hierarchies: tuple[Hierarchy, ...], metric: str = "prec") -> tuple[int, ...] | None:
        """Least height ('height') or least share of the hierarchies climbed ('prec'); ties lexicographic."""
        cost = {"height": lambda n: sum(n), "prec": lambda n: sum(a / h.height for a, h in zip(n, hierarchies, strict=True))}[metric]
        return min(self.passing, key=lambda n: (round(cost(n), 12), n), default=None)


def base_cuboid(df: DataFrame, hierarchies: tuple[Hierarchy, ...], sensitive: str | None) -> DataFrame:
    keep = [h.attr for h in hierarchies] + [c for h in hierarchies if h.kind == "taxonomy" for c in h.steps[:-1]]
    keep = list(dict.fromkeys(keep))
    sa = F.coalesce(F.col(sensitive).cast("string"), F.lit(NO_VALUE)) if sensitive else F.lit("")
    return df.select(*keep, sa.alias("sa")).groupBy(*keep, "sa").agg(F.count("*").alias("cnt"))


def evaluate(cuboid: DataFrame, nodes: list[Node], hierarchies: tuple[Hierarchy, ...], need: Requirement, per_job: int = 32) -> dict[Node, int]:
    """Rows in groups that fail the requirement, by node; one job for up to per_job nodes."""
    out: dict[Node, int] = {}
    for at in range(0, len(nodes), per_job):
        part = nodes[at : at + per_job]
        keys = [F.struct(F.lit(i).alias("node"), F.array(*(hierarchies[a].column(lv).cast("string") for a, lv in n)).alias("key")) for i, n in enumerate(part)]
        rolled = cuboid.select("sa", "cnt", F.explode(F.array(*keys)).alias("x")).groupBy("x.node", "x.key", "sa").agg(F.sum("cnt").alias("c"))
        groups = rolled.groupBy("node", "key").agg(F.sum("c").alias("n"), (~need.principle.check()).alias("bad"))
        rows = groups.groupBy("node").agg(F.sum(F.when(F.col("bad"), F.col("n")).otherwise(0)).alias("failing")).collect()  # one row a node
        failing = {r["node"]: r["failing"] for r in rows}
        out |= {n: int(failing.get(i, 0)) for i, n in enumerate(part)}
    return out


def _above(node: Node, other: Node) -> bool:
    return all(a == b and x <= y for (a, x), (b, y) in zip(node, other, strict=True))


def search(df: DataFrame, hierarchies: tuple[Hierarchy, ...], need: Requirement, sensitive: str | None = None, exhaustive: bool = False) -> LatticeResult:
    """exhaustive: evaluate every node over all attributes, without pruning (baseline and check)."""
    cuboid = materialize(base_cuboid(df, hierarchies, sensitive))
    d, result = len(hierarchies), LatticeResult([])
    heights = [h.height for h in hierarchies]
    prune = need.monotone and not exhaustive
    passed: set[Node] = set()
    for size in range(1 if prune else d, d + 1):
        now: set[Node] = set()
        subsets = list(combinations(range(d), size))
        every = [tuple(zip(attrs, lv, strict=True)) for attrs in subsets for lv in product(*(range(heights[a] + 1) for a in attrs))]
        if prune and size > 1:
            nodes = [n for n in every if all(n[:i] + n[i + 1 :] in passed for i in range(size))]
            result.audit += [{"node": n, "outcome": "subset failed"} for n in every if n not in set(nodes)]
        else:
            nodes = every
        for total in range(max(sum(heights[a] for a in attrs) for attrs in subsets) + 1):
            stratum = [n for n in nodes if sum(lv for _, lv in n) == total and n not in now]
            for n, failing in evaluate(cuboid, stratum, hierarchies, need).items():
                ok = failing <= need.max_suppress
                result.audit.append({"node": n, "outcome": "passed" if ok else "failed", "failing": failing})
                if ok:
                    now.add(n)
                    if prune:
                        more = {m for m in nodes if m not in now and _above(n, m)}
                        result.audit += [{"node": m, "outcome": "marked"} for m in sorted(more)]
                        now |= more
        passed = now
    result.passing = sorted(tuple(lv for _, lv in n) for n in passed)
    return result


def greedy(df: DataFrame, hierarchies: tuple[Hierarchy, ...], need: Requirement, sensitive: str | None = None) -> tuple[int, ...] | None:
    """Baseline: raise the attribute with most distinct values until the requirement holds (within suppression)."""
    cuboid = materialize(base_cuboid(df, hierarchies, sensitive))
    levels = [0] * len(hierarchies)
    while True:
        node = tuple(enumerate(levels))
        if evaluate(cuboid, [node], hierarchies, need)[node] <= need.max_suppress:
            return tuple(levels)
        open_ = [i for i, h in enumerate(hierarchies) if levels[i] < h.height]
        if not open_:
            return None
        counts = cuboid.agg(*(F.count_distinct(hierarchies[i].column(levels[i])).alias(f"d{i}") for i in open_)).first()
        levels[max(open_, key=lambda i: (counts[f"d{i}"], -i))] += 1


def apply_node(df: DataFrame, levels: tuple[int, ...], hierarchies: tuple[Hierarchy, ...], need: Requirement, sensitive: str | None = None) -> DataFrame:
    """df with its quasi-identifiers generalised to a node; rows of groups that fail the requirement are left out."""
    general = {h.attr: h.column(lv) for h, lv in zip(hierarchies, levels, strict=True)}
    row = F.struct(*((general[c] if c in general else F.col(c)).alias(c) for c in df.columns))
    key = F.struct(*(general[h.attr].alias(f"q{i}") for i, h in enumerate(hierarchies)))
    sa = F.coalesce(F.col(sensitive).cast("string"), F.lit(NO_VALUE)) if sensitive else F.lit("")
    keyed = df.select(row.alias("row"), key.alias("key"), sa.alias("sa"))
    by_value = keyed.groupBy("key", "sa").agg(F.count("*").alias("c"))
    poor = by_value.groupBy("key").agg((~need.principle.check()).alias("bad")).where("bad").select(F.col("key").alias("poor"))
    return keyed.join(poor, keyed["key"].eqNullSafe(poor["poor"]), "left_anti").select("row.*")


def apply_best(df: DataFrame, hierarchies: tuple[Hierarchy, ...], need: Requirement, sensitive: str | None = None, metric: str = "prec") -> DataFrame | None:
    """df at the passing node that the metric likes best; None where no node passes."""
    best = search(df, hierarchies, need, sensitive).choose(hierarchies, metric)
    return None if best is None else apply_node(df, best, hierarchies, need, sensitive)


def exhaustive_sql(source: str, hierarchies: tuple[Hierarchy, ...], need: Requirement) -> str:
    """Every node evaluated in DuckDB; returns the passing ones. source has the attributes and sa."""
    parts = []
    for lv in product(*(range(h.height + 1) for h in hierarchies)):
        keys = ", ".join(h.sql(x) for h, x in zip(hierarchies, lv, strict=True))
        names = ", ".join(f"{x} AS {h.attr}_level" for h, x in zip(hierarchies, lv, strict=True))
        groups, bad = f"SELECT count(*) AS n, count(DISTINCT sa) AS l FROM src GROUP BY {keys}", f"n < {need.k} OR l < {need.distinct_l}"
        if need.recursive:
            c, l = need.recursive
            by_value = f"SELECT sa, count(*) AS c, {', '.join(f'{h.sql(x)} AS k{i}' for i, (h, x) in enumerate(zip(hierarchies, lv, strict=True)))} FROM src GROUP BY ALL"
            groups = f"SELECT sum(c) AS n, count(*) AS l, max(c) AS top, coalesce(list_sum(list_sort(list(c), 'DESC')[{l}:]), 0) AS tail FROM ({by_value}) GROUP BY {', '.join(f'k{i}' for i in range(len(hierarchies)))}"
            bad += f" OR top >= {c} * tail"
        parts.append(f"SELECT {names} FROM ({groups}) HAVING coalesce(sum(n) FILTER (WHERE {bad}), 0) <= {need.max_suppress}")
    return f"WITH src AS ({source}) " + " UNION ALL ".join(parts)


def nodes(df: DataFrame, hierarchies: tuple[Hierarchy, ...]) -> DataFrame:
    """(<attr>_level..., boxes): every node of the lattice, and the product of the attributes' distinct values there."""
    pairs = [F.struct(F.lit(i).alias("i"), F.lit(x).alias("level"), h.column(x).cast("string").alias("v")) for i, h in enumerate(hierarchies) for x in range(h.height + 1)]
    counts = df.select(F.explode(F.array(*pairs)).alias("p")).groupBy("p.i", "p.level").agg(F.count_distinct("p.v").alias("n"))
    out = None
    for i, h in enumerate(hierarchies):
        levels = df.sparkSession.range(h.height + 1).select(F.col("id").cast("int").alias("l"))
        mine = counts.where(F.col("i") == i).select("level", "n")
        axis = levels.join(F.broadcast(mine), levels["l"] == mine["level"], "left").select(F.col("l").alias(f"{h.attr}_level"), F.coalesce("n", F.lit(0)).alias(f"n{i}"))
        out = axis if out is None else out.crossJoin(F.broadcast(axis))
    boxes = F.lit(1).cast("long")
    for i in range(len(hierarchies)):
        boxes = boxes * F.col(f"n{i}")
    return out.select(*(f"{h.attr}_level" for h in hierarchies), boxes.alias("boxes"))
