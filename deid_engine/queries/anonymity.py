"""Queries on the person records: recoding, lattice search, principles, measures, options."""

from __future__ import annotations

from pyspark.sql import functions as F

from deid_engine import synth
from deid_engine.catalog import sql
from deid_engine.operators import incognito as inc
from deid_engine.operators import measures as mea
from deid_engine.operators import mondrian as mon
from deid_engine.operators import principles as pri
from deid_engine.operators.hierarchy import PERSON_HIERARCHIES as H
from deid_engine.queries.registry import query
from deid_engine.session import load

QI = ["age", "gender", "zipcode"]
CODED = f"SELECT age, CASE WHEN gender = 'Male' THEN 1 ELSE 0 END AS gender, CAST(zipcode AS INT) AS zipcode, diagnosis AS sa, balance, person_id FROM ({synth.PERSONS}) q"
#: The job of the worked table (three attributes, k = 2, l = 2) on a given one; the worked table itself is in the tests.
PARTS = "SELECT p_size AS size, CAST(split_part(p_brand, '#', 2) AS INT) AS brand, CAST(floor(p_retailprice) AS INT) AS price, p_type AS sa FROM part"
NODE = (3, 0, 4)
GENERAL = "SELECT person_id, " + ", ".join(f"{h.sql(x)} AS {h.attr}" for h, x in zip(H, NODE, strict=True)) + f", nation, region, diagnosis, balance FROM ({synth.PERSONS}) q"

for _name, _sql in (("person_records", synth.PERSONS), ("report_corpus", synth.REPORTS), ("report_gold", synth.GOLD), ("releases", synth.RELEASES), ("presence", synth.PRESENCE)):
    query(_name, _sql)(lambda spark, d, text=_sql: sql(spark, d, text))


def coded(spark, d):
    return sql(spark, d, CODED)


def general(spark, d):
    """Persons at one full-domain node, by the hierarchy expressions."""
    p = synth.persons(spark, d)
    out = {h.attr: h.column(x) for h, x in zip(H, NODE, strict=True)}
    return p.select("person_id", *(out[c].alias(c) for c in QI), "nation", "region", "diagnosis", "balance")


def _recoded(name, k, l_distinct=1, rule="predecessor", rounds=14, source=None, local=50_000, qi=QI):
    text = source or CODED

    @query(name, mon.recursive_sql(f"SELECT {', '.join(qi)}, sa FROM ({text}) s", qi, k, l_distinct, rounds, rule))
    def run(spark, d):
        p = sql(spark, d, text)
        g = mon.recode(p, qi, mon.Principle(k, l_distinct), "sa" if l_distinct > 1 else None, rule, local)
        return mon.group_bounds(p, qi, g)


_recoded("mondrian_table1", 2, 2, rounds=24, source=PARTS, qi=["size", "brand", "price"])
for _k in (2, 5, 10, 50):
    _recoded(f"mondrian_k{_k}", _k)
_recoded("mondrian_k2l2", 2, 2)
_recoded("mondrian_k5l3", 5, 3)
_recoded("mondrian_k5_plain_cut", 5, rule="plain")
_recoded("mondrian_k10_levels", 10, local=200)


#: Conditions of further principles on one side of a cut, for DuckDB: c counts by sensitive value, q their shares in the table, n the side's rows.
_TOP, _TAIL = "max(c)", "coalesce(list_sum(list_sort(list(c), 'DESC')[{0}:]), 0)"
_ENTROPY = "ln(sum(c)) - sum(c * ln(c)) / sum(c)"
_DISTANCE = "(sum(abs(c / CAST(n AS DOUBLE) - q)) + 1 - sum(q)) / 2"


def _recoded_by(name, principle, having):
    @query(name, mon.recursive_sql(f"SELECT age, gender, zipcode, sa FROM ({CODED}) s", QI, principle.k, principle.distinct_l, having=having))
    def run(spark, d):
        p = coded(spark, d)
        return mon.group_bounds(p, QI, mon.recode(p, QI, principle, "sa", local_cells=2000))


_recoded_by("mondrian_entropy_l2", mon.Principle(5, entropy_l=2.0), f"{_ENTROPY} >= ln(2) - 1e-9")
_recoded_by("mondrian_recursive", mon.Principle(5, recursive=(2.0, 2)), f"{_TOP} < 2 * {_TAIL.format(2)}")
_recoded_by("mondrian_t", mon.Principle(5, t=0.3), f"{_DISTANCE} <= 0.3 + 1e-9")
_recoded_by("mondrian_conjunction", mon.Principle(5, 3, t=0.4), f"{_DISTANCE} <= 0.4 + 1e-9")


def _hierarchy_sql(source: str, k: int, rounds: int = 18) -> str:
    """Splits of age at its median and of gender and zip code into the children of the covering node, unrolled."""
    ctes = [f"p0 AS MATERIALIZED (SELECT age, gender, zipcode, '1' AS g FROM ({source}) src)", "dom AS (SELECT max(age) - min(age) AS w FROM p0)"]
    prefix = "greatest(" + ", ".join(f"CASE WHEN count(DISTINCT substr(zipcode, 1, {x})) = 1 THEN {x} ELSE 0 END" for x in range(1, 6)) + ")"
    for r in range(rounds):
        ctes.append(f"m{r} AS MATERIALIZED (SELECT g, quantile_disc(age, 0.5) AS med, max(age) AS hi, min(age) AS lo, count(DISTINCT gender) AS sexes, {prefix} AS pre FROM p{r} GROUP BY g)")
        ctes.append(f"c{r} AS MATERIALIZED (SELECT m.g, hi, lo, sexes, pre, CASE WHEN med = hi THEN max(CASE WHEN age < hi THEN age END) ELSE med END AS cut FROM m{r} m JOIN p{r} p ON p.g = m.g GROUP BY ALL, med)".replace(" GROUP BY ALL, med", " GROUP BY m.g, hi, lo, sexes, pre, med"))
        options = [
            f"SELECT p.g, 0 AS j, (hi - lo) / CAST((SELECT w FROM dom) AS DOUBLE) AS width, CASE WHEN age <= cut THEN '0' ELSE '1' END AS child FROM p{r} p JOIN c{r} c ON p.g = c.g WHERE hi > lo",
            f"SELECT p.g, 1, 1.0, gender FROM p{r} p JOIN c{r} c ON p.g = c.g WHERE sexes > 1",
            f"SELECT p.g, 2, (5 - pre) / 5.0, substr(zipcode, 1, pre + 1) FROM p{r} p JOIN c{r} c ON p.g = c.g WHERE pre < 5",
        ]
        ctes.append(f"a{r} AS MATERIALIZED (SELECT g, j, CAST(width AS DOUBLE) AS width FROM (SELECT g, j, width, child, count(*) AS n FROM ({' UNION ALL '.join(options)}) o GROUP BY ALL) GROUP BY g, j, width HAVING min(n) >= {k} AND count(*) > 1)")
        ctes.append(f"b{r} AS MATERIALIZED (SELECT g, j FROM (SELECT *, row_number() OVER (PARTITION BY g ORDER BY width DESC, j) AS rn FROM a{r}) WHERE rn = 1)")
        child = "CASE j WHEN 0 THEN CASE WHEN age <= cut THEN '0' ELSE '1' END WHEN 1 THEN gender ELSE substr(zipcode, 1, pre + 1) END"
        ctes.append(f"p{r + 1} AS MATERIALIZED (SELECT age, gender, zipcode, CASE WHEN j IS NULL THEN p.g ELSE p.g || '/' || {child} END AS g FROM p{r} p JOIN c{r} c ON p.g = c.g LEFT JOIN b{r} b ON p.g = b.g)")
    return f"WITH {', '.join(ctes)} SELECT CAST(min(age) AS BIGINT) AS age_lo, CAST(max(age) AS BIGINT) AS age_hi, min(gender) AS gender_lo, max(gender) AS gender_hi, min(zipcode) AS zipcode_lo, max(zipcode) AS zipcode_hi, count(*) AS n FROM p{rounds} GROUP BY g"


@query("mondrian_hier", _hierarchy_sql(f"SELECT age, gender, zipcode FROM ({synth.PERSONS}) q", 5))
def mondrian_hier(spark, d):
    """Median splits of age, hierarchy-constrained splits of gender and zip code."""
    p = synth.persons(spark, d)
    return mon.group_bounds(p, QI, mon.recode_by_hierarchy(p, QI, {h.attr: h for h in H[1:]}, mon.Principle(5)))


@query("mondrian_single")
def mondrian_single(spark, d):
    """One set of median cuts an attribute, for the whole table."""
    p = coded(spark, d)
    return mon.group_bounds(p, QI, mon.recode_single(p, QI, mon.Principle(5)))


def _lattice(name, need, sensitive=None, minimal=False):
    source = f"SELECT age, gender, zipcode, diagnosis AS sa FROM ({synth.PERSONS}) q"
    text = inc.exhaustive_sql(source, H, need)
    cols = [f"{h.attr}_level" for h in H]
    if minimal:
        less = " AND ".join(f"b.{c} <= a.{c}" for c in cols)
        text = f"SELECT * FROM ({text}) a WHERE NOT EXISTS (SELECT 1 FROM ({text}) b WHERE {less} AND ({' OR '.join(f'b.{c} < a.{c}' for c in cols)}))"

    @query(name, text)
    def run(spark, d):
        r = inc.search(synth.persons(spark, d), H, need, sensitive)
        return spark.createDataFrame(r.minimal() if minimal else r.passing, ", ".join(f"{c} int" for c in cols))


_lattice("incognito_k2", inc.Requirement(2))
_lattice("incognito_k5", inc.Requirement(5))
_lattice("incognito_k5_minimal", inc.Requirement(5), minimal=True)
_lattice("incognito_k10", inc.Requirement(10))
_lattice("incognito_l2", inc.Requirement(5, 2), "diagnosis")
_lattice("incognito_suppress", inc.Requirement(5, max_suppress=15))


@query("lattice_exhaustive", inc.exhaustive_sql(f"SELECT age, gender, zipcode, diagnosis AS sa FROM ({synth.PERSONS}) q", H, inc.Requirement(5)))
def lattice_exhaustive(spark, d):
    r = inc.search(synth.persons(spark, d), H, inc.Requirement(5), exhaustive=True)
    return spark.createDataFrame(r.passing, "age_level int, gender_level int, zipcode_level int")


def _axis(h):
    return " UNION ALL ".join(f"SELECT {x} AS {h.attr}_level, count(DISTINCT {h.sql(x)}) AS {h.attr}_values FROM p" for x in range(h.height + 1))


@query("lattice_nodes", f"WITH p AS MATERIALIZED ({synth.PERSONS}) SELECT age_level, gender_level, zipcode_level, age_values * gender_values * zipcode_values AS boxes FROM ({_axis(H[0])}) a, ({_axis(H[1])}) g, ({_axis(H[2])}) z")
def lattice_nodes(spark, d):
    """All nodes of the persons' lattice, with the boxes that the values of the table span at each."""
    return inc.nodes(synth.persons(spark, d), H)


@query("greedy_full_domain")
def greedy_full_domain(spark, d):
    return spark.createDataFrame([inc.greedy(synth.persons(spark, d), H, inc.Requirement(5))], "age_level int, gender_level int, zipcode_level int")


_NEED = inc.Requirement(5, max_suppress=15)
_SUPPRESSED = f"WITH g AS ({GENERAL.replace(H[0].sql(3), H[0].sql(2))}) SELECT * FROM g WHERE (age, gender, zipcode) IN (SELECT (age, gender, zipcode) FROM g GROUP BY age, gender, zipcode HAVING count(*) >= 5)"


@query("incognito_apply_node", f"SELECT person_id, age, gender, zipcode, diagnosis FROM ({_SUPPRESSED}) r")
def incognito_apply(spark, d):
    p = synth.persons(spark, d).select("person_id", *QI, "diagnosis")
    return inc.apply_node(p, (2, 0, 4), H, _NEED)


_BEST = inc.exhaustive_sql(f"SELECT age, gender, zipcode, diagnosis AS sa FROM ({synth.PERSONS}) q", H, inc.Requirement(5))
_LEVELS = ", ".join(f"CASE {h.attr}_level " + " ".join(f"WHEN {x} THEN {h.sql(x)}" for x in range(h.height + 1)) + f" END AS {h.attr}" for h in H)
_PREC = " + ".join(f"{h.attr}_level / {float(h.height)}" for h in H)


@query("incognito_apply_best", f"WITH best AS (SELECT * FROM ({_BEST}) n ORDER BY round({_PREC}, 12), age_level, gender_level, zipcode_level LIMIT 1) SELECT person_id, {_LEVELS}, diagnosis FROM ({synth.PERSONS}) p, best")
def incognito_apply_best(spark, d):
    """The persons at the passing node that climbs least."""
    return inc.apply_best(synth.persons(spark, d).select("person_id", *QI, "diagnosis"), H, inc.Requirement(5))


_lattice("incognito_recursive", inc.Requirement(5, recursive=(2.0, 2)), "diagnosis")


@query("l_diversity_multi", " UNION ALL ".join(f"SELECT '{s}' AS attribute, count(*) AS groups, count(*) FILTER (WHERE l < 2) AS violating_groups FROM (SELECT count(DISTINCT {s}) AS l FROM ({synth.PERSONS}) p GROUP BY nation, {o})" for s, o in (("diagnosis", "gender"), ("gender", "diagnosis"))))
def l_diversity_multi(spark, d):
    return pri.diversity_each(synth.persons(spark, d), ["nation"], ["diagnosis", "gender"])


_CONJ = f"WITH v AS (SELECT nation, gender, diagnosis, count(*) AS c FROM ({synth.PERSONS}) p GROUP BY ALL), t AS (SELECT diagnosis AS d, sum(c) / CAST((SELECT sum(c) FROM v) AS DOUBLE) AS q FROM v GROUP BY 1), w AS (SELECT *, sum(c) OVER (PARTITION BY nation, gender) AS n FROM v JOIN t ON diagnosis = d), g AS (SELECT sum(c) AS n, sum(c) >= 3 AND count(*) >= 2 AND {_DISTANCE} <= 0.3 + 1e-9 AS ok FROM w GROUP BY nation, gender) SELECT count(*) AS groups, count(*) FILTER (WHERE NOT ok) AS violating_groups, CAST(coalesce(sum(n) FILTER (WHERE NOT ok), 0) AS BIGINT) AS violating_rows FROM g"


@query("check_conjunction", _CONJ)
def check_conjunction(spark, d):
    return pri.check_principle(synth.persons(spark, d), ["nation", "gender"], "diagnosis", mon.Principle(3, 2, t=0.3))


@query("k_check_raw", f"SELECT min(n) AS min_size, count(*) AS groups, count(*) FILTER (WHERE n < 5) AS violating_groups, coalesce(CAST(sum(n) FILTER (WHERE n < 5) AS BIGINT), 0) AS violating_rows FROM (SELECT count(*) AS n FROM ({synth.PERSONS}) p GROUP BY age, gender, zipcode)")
def k_check_raw(spark, d):
    return pri.check_k(synth.persons(spark, d), QI, 5)


@query("k_check_generalised", f"SELECT min(n) AS min_size, count(*) AS groups, count(*) FILTER (WHERE n < 5) AS violating_groups, coalesce(CAST(sum(n) FILTER (WHERE n < 5) AS BIGINT), 0) AS violating_rows FROM (SELECT count(*) AS n FROM ({GENERAL}) p GROUP BY age, gender, zipcode)")
def k_check_generalised(spark, d):
    return pri.check_k(general(spark, d), QI, 5)


@query("k_check_entities", f"SELECT min(n) AS min_size, count(*) AS groups, count(*) FILTER (WHERE n < 5) AS violating_groups, coalesce(CAST(sum(r) FILTER (WHERE n < 5) AS BIGINT), 0) AS violating_rows FROM (SELECT count(DISTINCT o_custkey) AS n, count(*) AS r FROM orders JOIN ({GENERAL}) p ON o_custkey = person_id GROUP BY age, gender, zipcode)")
def k_check_entities(spark, d):
    rows = load(spark, d, "orders").select("o_custkey").join(general(spark, d), F.col("o_custkey") == F.col("person_id"))
    return pri.check_k(rows, QI, 5, "o_custkey")


_DIV = f"""WITH v AS (SELECT nation, gender, diagnosis, count(*) AS c FROM ({synth.PERSONS}) p GROUP BY 1, 2, 3),
r AS (SELECT *, row_number() OVER (PARTITION BY nation, gender ORDER BY c DESC, diagnosis) AS r FROM v)
SELECT nation, gender, CAST(sum(c) AS BIGINT) AS size, count(*) AS distinct_values, CAST(round((ln(sum(c)) - sum(c * ln(c)) / sum(c)) * 1000000) AS BIGINT) AS entropy,
 count(*) >= 2 AS distinct_ok, ln(sum(c)) - sum(c * ln(c)) / sum(c) >= ln(2) - 1e-9 AS entropy_ok,
 count(*) >= 2 AND max(c) FILTER (WHERE r = 1) < 2 * coalesce(sum(c) FILTER (WHERE r >= 2), 0) AS recursive_ok FROM r GROUP BY 1, 2"""


@query("l_diversity", _DIV)
def l_diversity(spark, d):
    return pri.diversity(synth.persons(spark, d), ["nation", "gender"], "diagnosis")


_TNUM = f"""WITH p AS (SELECT gender, region, age FROM ({synth.PERSONS}) q),
v AS (SELECT age, sum(count(*)) OVER (ORDER BY age) / CAST((SELECT count(*) FROM p) AS DOUBLE) AS q FROM p GROUP BY age),
g AS (SELECT gender, region, count(*) AS n FROM p GROUP BY 1, 2), m AS (SELECT count(*) AS m FROM v),
x AS (SELECT g.gender, g.region, v.age, v.q, (SELECT count(*) FROM p WHERE p.gender = g.gender AND p.region = g.region AND p.age <= v.age) / CAST(g.n AS DOUBLE) AS pc FROM g, v)
SELECT gender, region, CAST(round(sum(abs(pc - q)) / ((SELECT m FROM m) - 1) * 1000000) AS BIGINT) AS distance FROM x GROUP BY 1, 2"""


@query("t_close_numeric", _TNUM)
def t_close_numeric(spark, d):
    return pri.closeness_numeric(synth.persons(spark, d), ["gender", "region"], "age")


_TCAT = f"""WITH p AS (SELECT gender, region, diagnosis FROM ({synth.PERSONS}) q), q AS (SELECT diagnosis, count(*) / CAST((SELECT count(*) FROM p) AS DOUBLE) AS q FROM p GROUP BY 1),
g AS (SELECT gender, region, count(*) AS size FROM p GROUP BY 1, 2), o AS (SELECT gender, region, diagnosis, count(*) AS c FROM p GROUP BY 1, 2, 3)
SELECT g.gender, g.region, size, CAST(round(sum(abs(coalesce(c, 0) / CAST(size AS DOUBLE) - q)) / 2 * 1000000) AS BIGINT) AS distance FROM g CROSS JOIN q LEFT JOIN o ON o.gender = g.gender AND o.region = g.region AND o.diagnosis = q.diagnosis GROUP BY 1, 2, 3"""


@query("t_close_categorical", _TCAT)
def t_close_categorical(spark, d):
    return pri.closeness_categorical(synth.persons(spark, d), ["gender", "region"], "diagnosis")


_THIER = f"""WITH p AS (SELECT gender, diagnosis, nation, region FROM ({synth.PERSONS}) q), q AS (SELECT nation, region, count(*) / CAST((SELECT count(*) FROM p) AS DOUBLE) AS q FROM p GROUP BY 1, 2),
g AS (SELECT gender, diagnosis, count(*) AS size FROM p GROUP BY 1, 2), o AS (SELECT gender, diagnosis, nation, count(*) AS c FROM p GROUP BY 1, 2, 3),
x AS (SELECT g.gender, g.diagnosis, size, q.region, coalesce(c, 0) / CAST(size AS DOUBLE) - q AS x FROM g CROSS JOIN q LEFT JOIN o ON o.gender = g.gender AND o.diagnosis = g.diagnosis AND o.nation = q.nation),
i AS (SELECT gender, diagnosis, size, region, sum(greatest(x, 0)) AS up, sum(greatest(-x, 0)) AS down, sum(x) AS x FROM x GROUP BY 1, 2, 3, 4)
SELECT gender, diagnosis, size, CAST(round((sum(least(up, down)) / 2 + least(sum(greatest(x, 0)), sum(greatest(-x, 0)))) * 1000000) AS BIGINT) AS distance FROM i GROUP BY 1, 2, 3"""


@query("t_close_hier", _THIER)
def t_close_hier(spark, d):
    return pri.closeness_hierarchical(synth.persons(spark, d), ["gender", "diagnosis"], "nation", "region")


@query("delta_presence", f"SELECT age, gender, count(*) AS size, CAST(round(avg(CASE WHEN u IS NULL THEN 0.0 ELSE 1.0 END) * 1000000) AS BIGINT) AS share, avg(CASE WHEN u IS NULL THEN 0.0 ELSE 1.0 END) BETWEEN 0 AND 0.5 AS ok FROM ({GENERAL}) p LEFT JOIN (SELECT DISTINCT user_id AS u FROM events) e ON u = person_id GROUP BY 1, 2")
def delta_presence(spark, d):
    private = load(spark, d, "events").select(F.col("user_id").alias("person_id"))
    return pri.presence(general(spark, d), private, "person_id", ["age", "gender"], 0.0, 0.5)


_SIG = f"WITH r AS ({synth.RELEASES}), g AS (SELECT release_id, gender, substr(zipcode, 1, 1) AS z, string_agg(DISTINCT sensitive, ',' ORDER BY sensitive) AS s FROM r GROUP BY 1, 2, 3), p AS (SELECT r.release_id, person_id, s FROM r JOIN g ON r.release_id = g.release_id AND r.gender = g.gender AND substr(zipcode, 1, 1) = z)"


@query("m_invariance_check", f"{_SIG} SELECT a.release_id, count(*) AS persons, count(*) FILTER (WHERE a.s <> b.s) AS changed FROM p a JOIN p b ON b.release_id = a.release_id + 1 AND a.person_id = b.person_id GROUP BY 1")
def m_invariance_check(spark, d):
    r = synth.releases(spark, d).withColumn("z", F.substring("zipcode", 1, 1))
    return pri.invariance(r, ["gender", "z"], 2)


_BOUNDS5 = mon.recursive_sql(f"SELECT age, gender, zipcode, sa FROM ({CODED}) s", QI, 5)


def _bounds(spark, d, k=5):
    p = coded(spark, d)
    return mon.group_bounds(p, QI, mon.recode(p, QI, mon.Principle(k)))


@query("metric_discernibility", f"SELECT count(*) AS groups, CAST(sum(n) AS BIGINT) AS rows, CAST(sum(n * n) AS BIGINT) AS discernibility FROM (SELECT count(*) AS n FROM ({GENERAL}) p GROUP BY age, gender, zipcode)")
def metric_discernibility(spark, d):
    return mea.discernibility(general(spark, d), QI, 0, 0)


@query("metric_avg_class", f"SELECT CAST(round(sum(n) / CAST(count(*) AS DOUBLE) / 5 * 1000000) AS BIGINT) AS average_class FROM (SELECT count(*) AS n FROM ({GENERAL}) p GROUP BY age, gender, zipcode)")
def metric_avg_class(spark, d):
    return mea.average_class(general(spark, d), QI, 5)


@query("metric_ncp", f"WITH b AS ({_BOUNDS5}), dom AS (SELECT max(age_hi) - min(age_lo) AS a, max(zipcode_hi) - min(zipcode_lo) AS z FROM b) SELECT CAST(round(sum(n * ((age_hi - age_lo) / CAST(a AS DOUBLE) + (gender_hi - gender_lo) + (zipcode_hi - zipcode_lo) / CAST(z AS DOUBLE))) / (sum(n) * 3) * 1000000) AS BIGINT) AS certainty_penalty FROM b, dom")
def metric_ncp(spark, d):
    b = _bounds(spark, d)
    r = b.agg(*(f(f"{c}_{n}").alias(f"{c}_{n}") for c in QI for f, n in ((F.min, "lo"), (F.max, "hi")))).first()
    return mea.certainty_penalty(b, QI, {c: (r[f"{c}_lo"], r[f"{c}_hi"]) for c in QI})


_LOST = " + ".join(f"CASE WHEN {h.attr} IS NULL THEN 0 ELSE {x} / {float(h.height)} END" for h, x in zip(H, NODE, strict=True))
_CELLS = " + ".join(f"CASE WHEN {h.attr} IS NULL THEN 0 ELSE 1 END" for h in H)


@query("metric_prec", f"SELECT CAST(round((1 - sum({_LOST}) / sum({_CELLS})) * 1000000) AS BIGINT) AS precision_kept FROM ({synth.PERSONS}) p")
def metric_prec(spark, d):
    return mea.precision_kept(synth.persons(spark, d), QI, NODE, tuple(h.height for h in H))


@query("metric_query_error", f"WITH b AS ({_BOUNDS5}), t AS (SELECT CAST(floor(age / 10.0) * 10 AS INT) AS band, count(*) AS truth FROM ({synth.PERSONS}) p GROUP BY 1), e AS (SELECT band, sum(n * (least(age_hi, band + 9) - greatest(age_lo, band) + 1) / CAST(age_hi - age_lo + 1 AS DOUBLE)) AS est FROM t JOIN b ON age_hi >= band AND age_lo <= band + 9 GROUP BY 1) SELECT t.band, truth, CAST(round(abs(coalesce(est, 0) - truth) / greatest(truth, 1) * 1000000) AS BIGINT) AS error FROM t LEFT JOIN e ON t.band = e.band")
def metric_query_error(spark, d):
    return mea.query_error(_bounds(spark, d), synth.persons(spark, d))


@query("risk_prosecutor", f"SELECT CAST(round(1.0 / min(n) * 1000000) AS BIGINT) AS highest, CAST(round(count(*) / CAST(sum(n) AS DOUBLE) * 1000000) AS BIGINT) AS mean, count(*) FILTER (WHERE n = 1) AS unique_rows FROM (SELECT count(*) AS n FROM ({GENERAL}) p GROUP BY age, gender, zipcode)")
def risk_prosecutor(spark, d):
    return mea.prosecutor_risk(general(spark, d), QI)


@query("audit_splits")
def audit_splits(spark, d):
    """Every cut that was considered, region by region: attribute, normalised range, median, bounds and verdict."""
    rows: list = []
    mon.recode(coded(spark, d), QI, mon.Principle(5), local_cells=0, audit=rows)
    out = spark.createDataFrame([], mon.AUDIT)
    for r in rows:
        out = out.unionByName(r)
    return out


@query("audit_lattice")
def audit_lattice(spark, d):
    r = inc.search(synth.persons(spark, d), H, inc.Requirement(5))
    return spark.createDataFrame([(str(a["node"]), a["outcome"], a.get("failing")) for a in r.audit], "node string, outcome string, failing long")


@query("compare_methods")
def compare_methods(spark, d):
    """Discernibility and groups of local recoding, full-domain search and the greedy baseline at k = 5."""
    p, out = synth.persons(spark, d), []
    total = p.count()
    b = _bounds(spark, d).agg(F.count("*").alias("g"), F.sum(F.col("n") * F.col("n")).alias("dm")).first()
    out.append(("median split", b["g"], b["dm"]))
    best = inc.search(p, H, inc.Requirement(5)).choose(H)
    for name, node in (("full domain", best), ("greedy", inc.greedy(p, H, inc.Requirement(5)))):
        r = mea.discernibility(inc.apply_node(p.select("person_id", *QI, "diagnosis"), node, H, inc.Requirement(5)), QI, 0, total).first()
        out.append((name, r["groups"], r["discernibility"]))
    out.append(("removal", 1, total * total))
    return spark.createDataFrame(out, "method string, groups long, discernibility long")
