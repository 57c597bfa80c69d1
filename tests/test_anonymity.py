"""Worked table, invariants and equivalences of the recoders, and checks of principles."""

import numpy as np
import pytest
from pyspark.sql import functions as F

from deid_engine import policy, synth
from deid_engine.operators import incognito as inc
from deid_engine.operators import mondrian as mon
from deid_engine.operators import perturb
from deid_engine.operators import principles as pri
from deid_engine.operators.hierarchy import PERSON_HIERARCHIES as H
from deid_engine.queries import texts
from deid_engine.queries.anonymity import QI, coded

ROWS = [(1, 25, 1, 53710, "A"), (2, 28, 0, 53712, "B"), (3, 28, 1, 53711, "C"), (4, 26, 0, 53712, "A")]


def groups(spark, rows, principle, sa="sa", **kw):
    df = spark.createDataFrame(rows, "id int, age int, gender int, zipcode int, sa string")
    out = mon.publish(df, QI, mon.recode(df, QI, principle, sa, **kw)).groupBy("group").agg(F.sort_array(F.collect_list("id")).alias("ids")).collect()
    return sorted(r["ids"] for r in out)


def test_worked_table(spark):
    assert groups(spark, ROWS, mon.Principle(2, 2)) == [[1, 3], [2, 4]]
    assert groups(spark, ROWS, mon.Principle(2)) == [[1, 4], [2, 3]]


def test_worked_lattice(spark):
    df = spark.createDataFrame([(r[1], "Male" if r[2] else "Female", str(r[3]), r[4]) for r in ROWS], "age int, gender string, zipcode string, sa string")
    for need in (inc.Requirement(2), inc.Requirement(2, 2)):
        r = inc.search(df, H, need, "sa")
        assert len(r.passing) == 50 and r.minimal() == [(1, 0, 1)]
    assert inc.search(df, H, inc.Requirement(2), "sa", exhaustive=True).passing == inc.search(df, H, inc.Requirement(2), "sa").passing


@pytest.mark.parametrize(("k", "leaves"), [(2, 63), (5, 24), (10, 12), (50, 2)])
def test_anchors_and_level_equals_local(spark, sf, k, leaves):
    p = coded(spark, sf)
    b = mon.group_bounds(p, QI, mon.recode(p, QI, mon.Principle(k)))
    rows = sorted(map(tuple, b.collect()))
    assert len(rows) == leaves and min(r[-1] for r in rows) >= k and sum(r[-1] for r in rows) == 150
    levels = mon.group_bounds(p, QI, mon.recode(p, QI, mon.Principle(k), local_cells=10))
    assert sorted(map(tuple, levels.collect())) == rows


def test_edges_of_recoding(spark):
    assert groups(spark, ROWS[:1], mon.Principle(2)) == []
    assert groups(spark, [], mon.Principle(1)) == []
    same = [(i, 40, 1, 11111, "A") for i in range(6)]
    assert groups(spark, same, mon.Principle(2)) == [[0, 1, 2, 3, 4, 5]]
    assert groups(spark, same, mon.Principle(2, 2)) == []


def test_entropy_principle_is_checked_by_value_shares():
    assert not mon.Principle(1, entropy_l=2.0).holds(np.array([10.0, 1.0]))
    assert mon.Principle(1, entropy_l=2.0).holds(np.array([5.0, 5.0]))


def test_suppression_guard():
    assert not inc.Requirement(2, entropy_l=2.0, max_suppress=5).monotone
    assert inc.Requirement(2, 2, max_suppress=5).monotone


def test_node_is_applied_and_outliers_go(spark, sf):
    p = synth.persons(spark, sf).select("person_id", *QI, "diagnosis")
    need = inc.Requirement(5)
    node = inc.search(p, H, need).choose(H)
    out = inc.apply_node(p, node, H, need)
    assert out.count() == 150 and pri.check_k(out, QI, 5).first()["violating_rows"] == 0


def test_options_and_policy(spark, sf):
    p = synth.persons(spark, sf)
    assert policy.full_deid(p).columns == ["diagnosis", "balance"]
    assert "name" not in policy.partial_deid(p).columns and "age" in policy.partial_deid(p).columns
    with pytest.raises(policy.UntypedSpansError):
        policy.AttributePolicy({"PROTECTED": "direct"}).actions("statistical")
    with pytest.raises(ValueError):
        policy.AttributePolicy({"a": "nothing"})


def test_permutation_and_swap_keep_values(spark, sf):
    p = synth.persons(spark, sf).select("person_id", "gender", "age", "diagnosis")
    hist = lambda d, *by: sorted(map(tuple, d.groupBy(*by, "diagnosis").count().collect()))
    assert hist(perturb.permute_within_groups(p, "person_id", ["gender"], "diagnosis"), "gender") == hist(p, "gender")
    assert hist(perturb.swap_values(p, "person_id", ["gender"], "age", "diagnosis")) == hist(p)


def test_re_publication_keeps_signatures(spark, sf):
    r = synth.releases(spark, sf).withColumn("area", F.substring("zipcode", 1, 1))
    pick = lambda y: r.where(F.col("release_id") == y).select("person_id", "sensitive", "area")
    one = perturb.m_invariant_release(None, pick(1995), 2, ["area"]).cache()
    two = perturb.m_invariant_release(one, pick(1996), 2, ["area"]).cache()
    for rel in (one, two):
        b = rel.groupBy("bucket").agg(F.count("*").alias("n"), F.count_distinct("sensitive").alias("d"), F.count_distinct("signature").alias("s")).collect()
        assert b and all(x["n"] == x["d"] and x["n"] >= 2 and x["s"] == 1 for x in b)
    a, b = ({x["person_id"]: x["signature"] for x in rel.where("NOT counterfeit").collect()} for rel in (one, two))
    assert all(a[i] == b[i] for i in a.keys() & b.keys())


def test_every_release_is_published(spark, sf):
    out = texts.m_invariant_release(spark, sf).cache()
    assert {x[0] for x in out.select("release_id").distinct().collect()} == {x[0] for x in synth.releases(spark, sf).select("release_id").distinct().collect()}
    assert out.where("NOT counterfeit").groupBy("release_id", "person_id").count().where("count > 1").count() == 0
    kept = {}
    for x in out.orderBy("release_id").where("NOT counterfeit").collect():
        kept.setdefault(x["release_id"], {})[x["person_id"]] = x["signature"]
    years = sorted(kept)
    assert all(kept[a][i] == kept[b][i] for a, b in zip(years, years[1:], strict=False) for i in kept[a].keys() & kept[b].keys())


def test_buckets_of_skewed_values_are_distinct(spark):
    rows = [(i, "A" if i < 9000 else "B", "x") for i in range(10_000)] + [(20_000 + i, v, "y") for i, v in enumerate("AAABBC")] + [(30_000, "A", "z")]
    out = perturb.m_invariant_release(None, spark.createDataFrame(rows, "person_id long, sensitive string, area string"), 2, ["area"])
    b = out.groupBy("bucket").agg(F.count("*").alias("n"), F.count_distinct("sensitive").alias("d")).collect()
    assert all(x["n"] == x["d"] >= 2 for x in b)
    assert sorted(sum(x["n"] for x in b if x["bucket"].startswith(f"n:{a}:")) for a in "xyz") == [0, 6, 2000]


NULLS = [(1, 25, None, 53710, "A"), (2, None, 0, 53712, "B"), (3, 28, 1, None, None), (4, 26, 0, 53712, "A"), (4, 26, 0, 53712, "A"), (5, None, None, None, None)]


def test_recoding_keeps_rows_with_nulls_and_clashing_names(spark):
    df = spark.createDataFrame(NULLS, "id int, age int, gender int, zipcode int, sa string").selectExpr("*", "7 AS `group`", "8 AS age_lo", "9 AS q0")
    for local in (50_000, 0):
        out = mon.publish(df, QI, mon.recode(df, QI, mon.Principle(2, 2), "sa", local_cells=local))
        assert sorted(r["id"] for r in out.collect()) == [1, 2, 3, 4, 4, 5]
        assert out.where("group_size < 2").isEmpty() and {"group_input", "age_lo_input", "q0"} <= set(out.columns)
    text = df.selectExpr("id", "age", "CAST(gender AS STRING) AS gender", "CAST(zipcode AS STRING) AS zipcode", "sa")
    by_node = mon.publish(text, QI, mon.recode_by_hierarchy(text, QI, {h.attr: h for h in H[1:]}, mon.Principle(2)))
    assert by_node.count() == 6 and by_node.where("group_size < 2").isEmpty()


def test_null_sensitive_values_are_one_value_everywhere(spark):
    same = spark.createDataFrame([(40, "Male", "11111", None)] * 3, "age int, gender string, zipcode string, sa string")
    assert (0, 0, 0) in inc.search(same, H, inc.Requirement(2), "sa").passing
    assert inc.apply_node(same, (0, 0, 0), H, inc.Requirement(2), "sa").count() == 3
    assert inc.apply_node(same, (0, 0, 0), H, inc.Requirement(2, 2), "sa").count() == 0
    assert inc.apply_best(same, H, inc.Requirement(4), "sa") is None


def test_principles_of_one_region_agree_with_their_columns(spark):
    rng = np.random.default_rng(3)
    rows = [(int(g), int(v), int(rng.integers(1, 9))) for g in range(12) for v in rng.choice(5, rng.integers(1, 5), replace=False)]
    total = sum(r[2] for r in rows)
    share = {v: sum(r[2] for r in rows if r[1] == v) / total for v in range(5)}
    df = spark.createDataFrame([(g, v, c, share[v]) for g, v, c in rows], "g int, v int, c long, q double")
    for p in (mon.Principle(9), mon.Principle(2, 3), mon.Principle(1, entropy_l=2.5), mon.Principle(1, recursive=(1.5, 2)), mon.Principle(1, t=0.4)):
        got = {r["g"]: r["ok"] for r in df.groupBy("g").agg(p.check().alias("ok")).collect()}
        for g, ok in got.items():
            by = np.zeros(5)
            for x, v, c in rows:
                by[v] += c * (x == g)
            assert ok == p.holds(by, np.array([share[v] for v in range(5)]))


def test_numeric_closeness_equals_its_definition_without_nested_loops(spark):
    rng = np.random.default_rng(5)
    rows = [(int(g), int(v)) for g, v in zip(rng.integers(0, 4, 80), rng.integers(0, 30, 80), strict=True)] + [(9, 3)]
    df = spark.createDataFrame([*rows, (9, None)], "g int, v int")
    values = sorted({v for _, v in rows})
    out = pri.closeness_numeric(df, ["g"], "v")
    for r in out.collect():
        own = [v for g, v in rows if g == r["g"]]
        d = sum(abs(sum(x <= v for x in own) / len(own) - sum(x <= v for _, x in rows) / len(rows)) for v in values) / (len(values) - 1)
        assert abs(r["distance"] - d * 1e6) <= 1
    tree = df.where("v IS NOT NULL").withColumn("u", F.col("v") % 3)
    for plan in (out, pri.closeness_hierarchical(tree, ["g"], "v", "u")):
        text = plan._jdf.queryExecution().toString()
        assert "CartesianProduct" not in text and "NestedLoop" not in text


def test_integrated_path_on_texts_with_gaps(spark, sf):
    from deid_engine.plans import integrated

    docs = synth.reports(spark, sf).select("report_id", "text").limit(40).unionByName(spark.createDataFrame([(-1, None), (-2, "")], "report_id long, text string"))
    persons = synth.persons(spark, sf)
    for option, algorithm in (("full", "median"), ("statistical", "median"), ("statistical", "full_domain")):
        got = integrated.deidentify(docs, "report_id", persons, texts._by_rules, option, mon.Principle(2), algorithm, H)
        assert got.texts.count() == 42 and got.texts.where("report_id = -1").first()["text"] is None
    assert got.view.count() == got.view.select("entity").distinct().count()
    alone = integrated.deidentify(docs, "report_id", persons, texts._by_rules, "full", link=False)
    assert alone.view.count() == 42


@pytest.mark.parametrize("principle", [mon.Principle(3), mon.Principle(3, 2), mon.Principle(4, t=0.4)])
def test_single_dimensional_cuts_equal_brute_force(spark, principle):
    r = np.random.default_rng(5)
    rows = [(int(r.integers(20, 60)), int(r.integers(0, 2)), int(r.integers(100, 130)), "ABC"[int(r.integers(0, 3))]) for _ in range(60)] + [(None, 1, 110, "A"), (None, 0, 111, None), (33, None, 112, "B")]
    df = spark.createDataFrame(rows, "age int, gender int, zipcode int, sa string")
    got = mon.publish(df, QI, mon.recode_single(df, QI, principle, "sa"))
    assert got.count() == len(rows)

    low = [min(x[j] for x in rows if x[j] is not None) - 1 for j in range(3)]
    plain = [tuple(low[j] if x[j] is None else x[j] for j in range(3)) for x in rows]
    codes = [["A", "B", "C", None].index(x[3]) for x in rows]
    shares, cuts = np.bincount(codes, minlength=4) / len(rows), [[], [], []]
    boxes = lambda at: [tuple(sum(c < v for c in at[j]) for j, v in enumerate(x)) for x in plain]

    def holds(at):
        of = {}
        for box, code in zip(boxes(at), codes, strict=True):
            of.setdefault(box, np.zeros(4))[code] += 1
        return all(principle.holds(n, shares) for n in of.values())

    while True:
        offers = []
        for j in range(3):
            every = sorted(x[j] for x in plain)
            for part in {sum(c < v for c in cuts[j]) for v in every}:
                vs = [v for v in every if sum(c < v for c in cuts[j]) == part]
                cut = vs[(len(vs) - 1) // 2]
                if vs[0] < vs[-1]:
                    cut = max(v for v in vs if v < cut) if cut == vs[-1] else cut
                    offers.append((-(vs[-1] - vs[0]) / (every[-1] - every[0]), j, cut))
        good = next((o for o in sorted(offers) if holds([sorted([*c, o[2]]) if j == o[1] else c for j, c in enumerate(cuts)])), None)
        if good is None:
            break
        cuts[good[1]] = sorted([*cuts[good[1]], good[2]])
    want = sorted(sorted(i for i, b in enumerate(boxes(cuts)) if b == box) for box in set(boxes(cuts)))
    sizes = sorted(x["group_size"] for x in got.select("group", "group_size").distinct().collect())
    assert sizes == sorted(map(len, want)) and len(want) > 1
    bounds = {(x["age_lo"], x["age_hi"], x["zipcode_lo"], x["zipcode_hi"]) for x in got.collect()}
    known = lambda ids, j, f: f((rows[i][j] for i in ids if rows[i][j] is not None), default=None)
    assert bounds == {(known(g, 0, min), known(g, 0, max), known(g, 2, min), known(g, 2, max)) for g in want}


def test_single_dimensional_without_rows_or_groups(spark):
    df = spark.createDataFrame([(1, 2, 3, "A")], "age int, gender int, zipcode int, sa string")
    assert mon.recode_single(df.limit(0), QI, mon.Principle(2)).count() == 0
    assert mon.recode_single(df, QI, mon.Principle(2)).count() == 0
    assert mon.recode_single(df, QI, mon.Principle(1)).count() == 1


def test_nodes_and_precision_are_read_from_the_table(spark, sf):
    from deid_engine.operators import measures as mea

    df = spark.createDataFrame([(25, "Male", "53710"), (28, None, "53712")], "age int, gender string, zipcode string")
    boxes = {tuple(r)[:-1]: r["boxes"] for r in inc.nodes(df, H).collect()}
    assert len(boxes) == 72 and boxes[0, 0, 0] == 2 * 1 * 2 and boxes[H[0].height, 0, 1] == 1 * 1 * 1
    # five values are there, of which two are raised by half their hierarchy
    assert mea.precision_kept(df, QI, (1, 0, 0), (2, 1, 5)).first()[0] == 800_000


@pytest.mark.parametrize("name", ["mondrian_table1", "lattice_nodes", "metric_prec"])
def test_reads_a_given_table(spark, sf, name):
    from deid_engine.queries import registry

    assert registry.queries()[name](spark, sf).inputFiles()


@pytest.mark.parametrize("principle", [mon.Principle(5), mon.Principle(3, 2), mon.Principle(3, t=0.4)])
@pytest.mark.parametrize("rule", ["predecessor", "plain"])
def test_single_cuts_in_one_task_equal_those_by_jobs(spark, principle, rule):
    rng = np.random.default_rng(9)
    rows = [(int(a), int(g), int(z), "ABC"[int(s)]) for a, g, z, s in zip(rng.integers(20, 40, 60), rng.integers(0, 2, 60), rng.integers(100, 130, 60), rng.integers(0, 3, 60), strict=True)]
    df = spark.createDataFrame(rows, "age int, gender int, zipcode int, sa string")
    one, jobs = (sorted(map(tuple, mon.recode_single(df, QI, principle, "sa", rule, local_cells=n).collect())) for n in (1000, 0))
    assert one == jobs and len({r[-1] for r in one}) > 1
