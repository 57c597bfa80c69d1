"""Queries on text: extraction, markup, rewriting, linkage, annotation."""

from __future__ import annotations

from concurrent.futures import ThreadPoolExecutor

from pyspark.sql import functions as F

from deid_engine import policy, synth
from deid_engine.functions.text import FeatureRegistry, explain_features, strip_html, tokenize, tokens
from deid_engine.operators import annotation, crf, linking, measures, mondrian, perturb, rules
from deid_engine.queries.anonymity import CODED, QI, coded
from deid_engine.operators.hierarchy import PERSON_HIERARCHIES
from deid_engine.plans import integrated
from deid_engine.queries.registry import query
from deid_engine.session import load, spread, stored

LABELS = ["O", *synth.LABELS]

for _r in rules.DOCUMENT_PACK:
    _key = {"Email": "doc_emails", "IPv4": "doc_ips", "Phone": "doc_phones", "Card": "doc_cards", "Secret": "doc_secrets"}[_r.label]

    def _doc_rule(spark, d, rule=_r):
        return rules.find(load(spark, d, "documents"), "doc_id", (rule,)).select("doc_id", "value")

    query(_key, f"SELECT doc_id, unnest(regexp_extract_all(text, '{_r.pattern}')) AS value FROM documents")(_doc_rule)

_DOC_SPANS = " UNION ALL ".join(f"SELECT doc_id, lang, '{r.label}' AS label, unnest(regexp_extract_all(text, '{r.pattern}')) AS value FROM documents" for r in rules.DOCUMENT_PACK)


def doc_spans(spark, d):
    return rules.find(load(spark, d, "documents"), "doc_id", rules.DOCUMENT_PACK)


@query("doc_identifier_counts", f"SELECT lang, label, count(*) AS spans, count(DISTINCT doc_id) AS docs FROM ({_DOC_SPANS}) s GROUP BY 1, 2")
def doc_identifier_counts(spark, d):
    s = doc_spans(spark, d).join(load(spark, d, "documents").select("doc_id", "lang"), "doc_id")
    return s.groupBy("lang", "label").agg(F.count("*").alias("spans"), F.count_distinct("doc_id").alias("docs"))


@query("pages_text_identifiers")
def pages_text_identifiers(spark, d):
    pages = load(spark, d, "pages").select("page_id", strip_html(F.col("html")).alias("text"))
    return rules.find(pages, "page_id", rules.DOCUMENT_PACK).select("page_id", "label", "value")


for _t, _k in (("conversations", "conv_id"), ("benchmark", "item_id")):
    _s = " UNION ALL ".join(f"SELECT '{r.label}' AS label, coalesce(sum(len(regexp_extract_all(text, '{r.pattern}'))), 0) AS n FROM {_t}" for r in rules.DOCUMENT_PACK)

    def _control(spark, d, table=_t):
        t = load(spark, d, table)
        one = t.agg(*(F.coalesce(F.sum(F.size(F.regexp_extract_all("text", F.lit(r.pattern), F.lit(0)))), F.lit(0)).alias(r.label) for r in rules.DOCUMENT_PACK))
        return one.unpivot([], [r.label for r in rules.DOCUMENT_PACK], "label", "n")

    query(f"{'conversation' if _t == 'conversations' else _t}_negative_control", f"SELECT label, CAST(n AS BIGINT) AS n FROM ({_s}) s")(_control)

_WORDS = "SELECT item_id, generate_subscripts(w, 1) - 1 AS pos, unnest(w) AS token FROM (SELECT item_id, regexp_extract_all(text, '[\\p{L}]+|[0-9]+|[^\\s\\p{L}0-9]') AS w FROM benchmark) b"


@query("tokens", f"SELECT item_id, CAST(pos AS INT) AS pos, token FROM ({_WORDS}) t")
def tokens_query(spark, d):
    return tokenize(load(spark, d, "benchmark"), "item_id").select("item_id", "pos", "token")


@query("tokens_features", f"""SELECT item_id, CAST(pos AS INT) AS pos, token, coalesce(lower(lag(token) OVER w), '<s>') AS prev_word, coalesce(lower(lead(token) OVER w), '</s>') AS next_word,
  CASE WHEN regexp_matches(token, '^\\p{{Lu}}+$') AND length(token) > 1 THEN 'all' WHEN regexp_matches(token, '^\\p{{Lu}}') THEN 'initial' WHEN regexp_matches(token, '\\p{{Lu}}') THEN 'mixed' ELSE 'none' END AS caps,
  CAST(regexp_matches(token, '[^\\p{{L}}\\p{{N}}]') AS VARCHAR) AS special, CAST(regexp_matches(token, '^[0-9]+$') AS VARCHAR) AS is_number FROM ({_WORDS}) t WINDOW w AS (PARTITION BY item_id ORDER BY pos)""")
def tokens_features(spark, d):
    reg = FeatureRegistry()
    for n in reg.spec():
        if n not in ("prev_word", "next_word", "caps", "special", "is_number"):
            reg.disable(n)
    f = explain_features(load(spark, d, "benchmark"), "item_id", reg)
    return f.select("item_id", "pos", "token", *(F.substring(F.get("features", i), F.lit(len(n) + 2), F.lit(1 << 20)).alias(n) for i, n in enumerate(reg.spec())))


# ---- decoders of the field model with fixed weights: labels 0 to 2 over the tokens of `benchmark` -----------------

_START, _TRANS = (1, 0, -1), ((1, 0, -1), (0, 2, 0), (0, -2, 1))
_U = ("1", "CASE WHEN regexp_matches(token, '^[0-9]+$') THEN 3 ELSE 0 END + length(token) % 2", "CASE WHEN length(token) > 6 THEN 2 ELSE 0 END + pos % 2")
_WEIGHTED = f"e AS MATERIALIZED (SELECT item_id, CAST(pos AS INT) AS pos, length(token) % 3 AS y, {', '.join(f'CAST({x} AS DOUBLE) AS u{j}' for j, x in enumerate(_U))}, count(*) OVER (PARTITION BY item_id) AS n FROM ({_WORDS}) t)"


def _weighted(spark, d):
    ts = load(spark, d, "benchmark").select("item_id", tokens(F.col("text")).alias("t"))
    u = F.transform("t", lambda t, i: F.array(F.lit(1), F.when(t["token"].rlike("^[0-9]+$"), 3).otherwise(0) + F.length(t["token"]) % 2, F.when(F.length(t["token"]) > 6, 2).otherwise(0) + i % 2))
    return ts.select("item_id", u.alias("u"), F.transform("t", lambda t: F.length(t["token"]) % 3).alias("y"))


def _decoded(spark, d, how):
    import numpy as np

    return crf.decode(_weighted(spark, d), "item_id", np.array(_START, dtype=float), np.array(_TRANS, dtype=float), how)


def _log_sum(parts):
    top = f"greatest({', '.join(parts)})"
    return f"{top} + ln({' + '.join(f'exp({p} - {top})' for p in parts)})"


_FORWARD = f"""f AS (SELECT item_id, pos, {', '.join(f'u{j} + {_START[j]} AS a{j}' for j in range(3))} FROM e WHERE pos = 0
 UNION ALL SELECT e.item_id, e.pos, {', '.join(f'u{j} + ' + _log_sum([f'(a{i} + {_TRANS[i][j]})' for i in range(3)]) for j in range(3))} FROM f JOIN e ON e.item_id = f.item_id AND e.pos = f.pos + 1)"""
_BACKWARD = f"""b AS (SELECT item_id, pos, u0, u1, u2, CAST(0 AS DOUBLE) AS b0, CAST(0 AS DOUBLE) AS b1, CAST(0 AS DOUBLE) AS b2 FROM e WHERE pos = n - 1
 UNION ALL SELECT e.item_id, e.pos, e.u0, e.u1, e.u2, {', '.join(_log_sum([f'({_TRANS[i][j]} + b.u{j} + b{j})' for j in range(3)]) for i in range(3))} FROM b JOIN e ON e.item_id = b.item_id AND e.pos = b.pos - 1)"""
_LOG_Z = f"z AS (SELECT f.item_id, {_log_sum(['a0', 'a1', 'a2'])} AS z FROM f JOIN e ON e.item_id = f.item_id AND e.pos = f.pos WHERE f.pos = n - 1)"


def _best_sql():
    """Best scores with the path that leads to each label; ties to the lowest label."""
    cols = []
    for j in range(3):
        came = [f"(s{i} + {_TRANS[i][j]})" for i in range(3)]
        path = f"CASE WHEN {came[0]} >= {came[1]} AND {came[0]} >= {came[2]} THEN p0 WHEN {came[1]} >= {came[2]} THEN p1 ELSE p2 END"
        cols += [f"u{j} + greatest({', '.join(came)})", f"list_append({path}, {j})"]
    first = ", ".join(f"u{j} + {_START[j]} AS s{j}, [{j}] AS p{j}" for j in range(3))
    last = "CASE WHEN s0 >= s1 AND s0 >= s2 THEN p0 WHEN s1 >= s2 THEN p1 ELSE p2 END"
    return f"""WITH RECURSIVE {_WEIGHTED}, v AS (SELECT item_id, pos, n, {first} FROM e WHERE pos = 0 UNION ALL SELECT e.item_id, e.pos, e.n, {', '.join(cols)} FROM v JOIN e ON e.item_id = v.item_id AND e.pos = v.pos + 1),
w AS (SELECT item_id, {last} AS p FROM v WHERE pos = n - 1) SELECT item_id, CAST(generate_subscripts(p, 1) - 1 AS INT) AS pos, CAST(unnest(p) AS INT) AS label FROM w"""


@query("crf_viterbi_fixed", _best_sql())
def crf_viterbi_fixed(spark, d):
    return _decoded(spark, d, "viterbi")


@query("crf_posterior_fixed", f"WITH RECURSIVE {_WEIGHTED}, {_FORWARD}, {_BACKWARD}, {_LOG_Z} " + " UNION ALL ".join(f"SELECT f.item_id, f.pos, {j} AS label, CAST(round(1e6 * exp(a{j} + b{j} - z)) AS BIGINT) AS millionths FROM f JOIN b ON f.item_id = b.item_id AND f.pos = b.pos JOIN z ON z.item_id = f.item_id" for j in range(3)))
def crf_posterior_fixed(spark, d):
    return _decoded(spark, d, "posterior").select("item_id", "pos", "label", F.round(F.col("p") * 1e6).cast("long").alias("millionths"))


_STEP = "CASE lag(y) OVER w " + " ".join(f"WHEN {i} THEN CASE y " + " ".join(f"WHEN {j} THEN {_TRANS[i][j]}" for j in range(3)) + " END" for i in range(3)) + " ELSE CASE y " + " ".join(f"WHEN {j} THEN {_START[j]}" for j in range(3)) + " END END"


@query("crf_score_fixed", f"WITH RECURSIVE {_WEIGHTED}, {_FORWARD}, {_LOG_Z}, s AS (SELECT item_id, CASE y WHEN 0 THEN u0 WHEN 1 THEN u1 ELSE u2 END + {_STEP} AS s FROM e WINDOW w AS (PARTITION BY item_id ORDER BY pos)) SELECT s.item_id, CAST(sum(s) AS BIGINT) AS score, CAST(round(1e6 * min(z)) AS BIGINT) AS log_z_millionths FROM s JOIN z ON s.item_id = z.item_id GROUP BY 1")
def crf_score_fixed(spark, d):
    """Score of the labels that token lengths give, and the logarithm of the partition function."""
    return _decoded(spark, d, "score").select("item_id", F.col("score").cast("long").alias("score"), F.round(F.col("log_z") * 1e6).cast("long").alias("log_z_millionths"))


@query("audit_features")
def audit_features(spark, d):
    return explain_features(synth.reports(spark, d), "report_id", FeatureRegistry())


def rule_spans(spark, d):
    docs = stored(synth.reports(spark, d).select("report_id", "text"))  # read once a rule
    return rules.resolve_overlaps(rules.find(docs, "report_id", rules.REPORT_PACK), "report_id")


_RULE_SQL = " UNION ALL ".join(f"SELECT report_id, '{r.label}' AS label, unnest(regexp_extract_all(text, '{r.pattern}', {2 if r.before else 0})) AS value FROM r" for r in rules.REPORT_PACK)


@query("report_spans_rules", f"WITH r AS ({synth.REPORTS}) {_RULE_SQL}")
def report_spans_rules(spark, d):
    return rule_spans(spark, d).select("report_id", "label", "value")


@query("rule_scores")
def rule_scores(spark, d):
    return measures.span_scores(rule_spans(spark, d), synth.gold(spark, d))


_VALUE_SCORES = f"WITH r AS ({synth.REPORTS}), p AS (SELECT DISTINCT * FROM ({_RULE_SQL})), g AS (SELECT DISTINCT report_id, label, value FROM ({synth.GOLD}) q) SELECT coalesce(p.label, g.label) AS label, count(p.value) FILTER (WHERE g.value IS NOT NULL) AS tp, count(p.value) FILTER (WHERE g.value IS NULL) AS fp, count(g.value) FILTER (WHERE p.value IS NULL) AS fn FROM p FULL OUTER JOIN g ON p.report_id = g.report_id AND p.label = g.label AND p.value = g.value GROUP BY 1"


def _value_scores(pred, gold):
    p, g = (x.select("report_id", "label", "value").distinct().withColumn(n, F.lit(1)) for x, n in ((pred, "p"), (gold, "g")))
    j = p.join(g, ["report_id", "label", "value"], "full_outer")
    return j.groupBy("label").agg(F.count_if(F.col("p").isNotNull() & F.col("g").isNotNull()).alias("tp"), F.count_if(F.col("g").isNull()).alias("fp"), F.count_if(F.col("p").isNull()).alias("fn"))


@query("rule_value_scores", _VALUE_SCORES)
def rule_value_scores(spark, d):
    return _value_scores(rule_spans(spark, d), synth.gold(spark, d))


@query("rule_subset_recall", f"{_VALUE_SCORES.replace(_RULE_SQL, ' UNION ALL '.join(x for x in _RULE_SQL.split(' UNION ALL ') if 'RecordNo' in x or 'AccountNo' in x))}")
def rule_subset_recall(spark, d):
    pack = tuple(r for r in rules.REPORT_PACK if r.label in ("RecordNo", "AccountNo"))
    return _value_scores(rules.find(synth.reports(spark, d), "report_id", pack), synth.gold(spark, d))


_TAGGED = synth.piecewise(lambda label, e: f"CASE WHEN {e} = '' THEN '' ELSE '<{label}>' || {e} || '</{label}>' END")


@query("markup_render", f"SELECT report_id, text AS marked FROM ({_TAGGED}) t")
def markup_render(spark, d):
    return rules.render_markup(synth.reports(spark, d), synth.gold(spark, d), "report_id")


@query("markup_parse", synth.GOLD)
def markup_parse(spark, d):
    return rules.parse_markup(markup_render(spark, d), "report_id")[1]


def _rewrite(name, actions):
    def new(label, e):
        return {"remove": "''", "mask": f"regexp_replace({e}, '[A-Za-z0-9]', '*', 'g')", "tag": f"CASE WHEN {e} = '' THEN '' ELSE '[{label}]' END", "keep": e}[actions[label]]

    @query(name, synth.piecewise(new))
    def run(spark, d):
        docs = synth.reports(spark, d).select("report_id", "text")
        return rules.rewrite(docs, synth.gold(spark, d), "report_id", actions)


_rewrite("rewrite_full", policy.LABEL_POLICY.actions("full"))
_rewrite("rewrite_partial", policy.LABEL_POLICY.actions("partial"))
_rewrite("rewrite_tag", dict.fromkeys(synth.LABELS, "tag"))
_rewrite("rewrite_mask", dict.fromkeys(synth.LABELS, "mask"))
_FULL = policy.LABEL_POLICY.actions("full")


@query("rewrite_statistical")
def rewrite_statistical(spark, d):
    """Age and zip code of each report are replaced by the released interval of the person linked to it."""
    p = coded(spark, d)
    released = mondrian.publish(p, QI, mondrian.recode(p, QI, mondrian.Principle(5, 2), "sa"))
    box = released.select("person_id", *(F.concat(F.col(f"{c}_lo").cast("int").cast("string"), F.lit("-"), F.col(f"{c}_hi").cast("int").cast("string")).alias(c) for c in ("age", "zipcode")))
    reports = synth.reports(spark, d).select("report_id", "person_id", "text")
    spans = synth.gold(spark, d).join(reports.select("report_id", "person_id"), "report_id").join(box, "person_id", "left")
    spans = spans.withColumn("general", F.when(F.col("label") == "Age", F.col("age")).when(F.col("label") == "Zipcode", F.col("zipcode")))
    return rules.rewrite(reports.drop("person_id"), spans, "report_id", policy.LABEL_POLICY.actions("statistical"), "general")


@query("before_after", f"WITH a AS ({synth.REPORTS}), b AS ({synth.piecewise(lambda label, e: {'mask': f'regexp_replace({e}, {chr(39)}[A-Za-z0-9]{chr(39)}, {chr(39)}*{chr(39)}, {chr(39)}g{chr(39)})', 'remove': chr(39) * 2, 'keep': e}[_FULL[label]])}) SELECT a.report_id, a.text AS before, b.text AS after FROM a JOIN b ON a.report_id = b.report_id")
def before_after(spark, d):
    docs = synth.reports(spark, d).select("report_id", "text")
    after = rules.rewrite(docs, synth.gold(spark, d), "report_id", _FULL)
    return docs.withColumnRenamed("text", "before").join(after.withColumnRenamed("text", "after"), "report_id")


@query("leak_rate", f"WITH t AS ({synth.piecewise(lambda label, e: {'mask': f'regexp_replace({e}, {chr(39)}[A-Za-z0-9]{chr(39)}, {chr(39)}*{chr(39)}, {chr(39)}g{chr(39)})', 'remove': chr(39) * 2, 'keep': e}[_FULL[label]])}), g AS ({synth.GOLD}) SELECT label, count(*) AS values, count(*) FILTER (WHERE contains(text, value)) AS readable FROM g JOIN t ON g.report_id = t.report_id WHERE label IN ('Name', 'RecordNo', 'AccountNo', 'Address') GROUP BY 1")
def leak_rate(spark, d):
    docs, g = synth.reports(spark, d).select("report_id", "text"), synth.gold(spark, d)
    return measures.leak_rate(rules.rewrite(docs, g, "report_id", _FULL), g, ["Name", "RecordNo", "AccountNo", "Address"])


@query("simple_scrub_group")
def simple_scrub_group(spark, d):
    """Baseline: every recognised identifier becomes its category."""
    return rules.rewrite(synth.reports(spark, d).select("report_id", "text"), rule_spans(spark, d), "report_id", dict.fromkeys(synth.LABELS, "tag"))


@query("deid_full", f"SELECT diagnosis, balance FROM ({synth.PERSONS}) p")
def deid_full(spark, d):
    return policy.full_deid(synth.persons(spark, d))


@query("deid_partial", f"SELECT birth_date, age, gender, zipcode, nation, region, diagnosis, balance FROM ({synth.PERSONS}) p")
def deid_partial(spark, d):
    return policy.partial_deid(synth.persons(spark, d))


@query("deid_statistical", mondrian.recursive_sql(f"SELECT age, gender, zipcode, sa FROM ({CODED}) s", QI, 5, 2, by_row=True))
def deid_statistical(spark, d):
    p = coded(spark, d)
    out = mondrian.publish(p, QI, mondrian.recode(p, QI, mondrian.Principle(5, 2), "sa"))
    return out.select(*(F.col(f"{c}_{n}").cast("long").alias(f"{c}_{n}") for c in QI for n in ("lo", "hi")), "sa")


@query("permute_groups", f"SELECT gender, nation, diagnosis, count(*) AS n FROM ({synth.PERSONS}) p GROUP BY 1, 2, 3")
def permute_groups(spark, d):
    p = synth.persons(spark, d).select("person_id", "gender", "nation", "diagnosis")
    return perturb.permute_within_groups(p, "person_id", ["gender", "nation"], "diagnosis").groupBy("gender", "nation", "diagnosis").agg(F.count("*").alias("n"))


@query("swap_values", f"SELECT diagnosis, count(*) AS n FROM ({synth.PERSONS}) p GROUP BY 1")
def swap_values(spark, d):
    p = synth.persons(spark, d).select("person_id", "region", "age", "diagnosis")
    return perturb.swap_values(p, "person_id", ["region"], "age", "diagnosis").groupBy("diagnosis").agg(F.count("*").alias("n"))


@query("m_invariant_release")
def m_invariant_release(spark, d):
    """Every release in order, each re-published from the one before it."""
    r = stored(synth.releases(spark, d).select("release_id", "person_id", "sensitive", F.substring("zipcode", 1, 1).alias("area")))
    last, out = None, None
    for y in sorted(x[0] for x in r.select("release_id").distinct().collect()):
        last = stored(perturb.m_invariant_release(last, r.where(F.col("release_id") == y).drop("release_id"), 2, ["area"]))
        named = last.withColumn("release_id", F.lit(y))
        out = named if out is None else out.unionByName(named)
    return out


# ---- linkage ----------------------------------------------------------------------------------------------------

_PIVOT = ", ".join(f"max(CASE WHEN label = '{x}' THEN value END) AS \"{x}\"" for x in synth.LABELS)
_ENTITIES = f"SELECT report_id, {_PIVOT} FROM ({synth.GOLD}) g GROUP BY 1"


def entities(spark, d):
    return linking.link_by_report(synth.gold(spark, d), synth.LABELS)


@query("link_by_report", _ENTITIES)
def link_by_report(spark, d):
    return entities(spark, d)


@query("link_attach_persons", f'WITH e AS ({_ENTITIES}), p AS ({synth.PERSONS}) SELECT report_id, person_id FROM e JOIN p ON "RecordNo" = record_no')
def link_attach_persons(spark, d):
    return linking.attach(entities(spark, d), synth.persons(spark, d), "RecordNo", "record_no").select("report_id", "person_id")


@query("link_new_entities", f'WITH e AS ({_ENTITIES}), p AS ({synth.PERSONS}) SELECT report_id FROM e WHERE NOT EXISTS (SELECT 1 FROM p WHERE record_no = "RecordNo")')
def link_new_entities(spark, d):
    p = synth.persons(spark, d).select("record_no")
    e = entities(spark, d)
    return e.join(p, e["RecordNo"] == p["record_no"], "left_anti").select("report_id")


@query("link_upsert", f'WITH e AS (SELECT "RecordNo" AS record_no, max("Zipcode") AS zipcode FROM ({_ENTITIES}) x WHERE "RecordNo" IS NOT NULL GROUP BY 1), p AS (SELECT record_no, CASE WHEN person_id % 2 = 0 THEN zipcode END AS zipcode FROM ({synth.PERSONS}) y) SELECT coalesce(p.record_no, e.record_no) AS record_no, coalesce(p.zipcode, e.zipcode) AS zipcode FROM p FULL OUTER JOIN e ON p.record_no = e.record_no')
def link_upsert(spark, d):
    view = synth.persons(spark, d).select("record_no", F.when(F.col("person_id") % 2 == 0, F.col("zipcode")).alias("zipcode"))
    extracted = entities(spark, d).where("RecordNo IS NOT NULL").groupBy(F.col("RecordNo").alias("record_no")).agg(F.max("Zipcode").alias("zipcode"))
    return linking.upsert(view, extracted, "record_no", ["zipcode"])


COMPARE = [linking.Comparator("c_name", "a_name", "b_name", 2), linking.Comparator("c_zip", "a_zip", "b_zip", 1), linking.Comparator("c_gender", "a_gender", "b_gender"), linking.Comparator("c_birth", "a_birth", "b_birth", 1)]
_NAMES = [c.name for c in COMPARE]


def pairs(spark, d, keep=lambda df: df):
    a = entities(spark, d).select("report_id", *(linking.normalize(x, F.col(x)).alias(n) for x, n in (("Name", "a_name"), ("Zipcode", "a_zip"), ("Gender", "a_gender"), ("BirthDate", "a_birth"))))
    a = keep(a)
    b = synth.persons(spark, d).select("person_id", F.lower("name").alias("b_name"), F.col("zipcode").alias("b_zip"), F.col("gender").alias("b_gender"), F.col("birth_date").cast("string").alias("b_birth"))
    return linking.candidate_pairs(a, b, "report_id", "person_id", [(F.col("a_zip"), F.col("b_zip")), (F.col("a_birth"), F.col("b_birth"))], COMPARE)


def _lvl(name, near):
    close = f"WHEN levenshtein(a_{name}, b_{name}) <= {near} THEN 1 " if near else ""
    return f"CASE WHEN a_{name} IS NULL OR b_{name} IS NULL THEN NULL WHEN a_{name} = b_{name} THEN 2 {close}ELSE 0 END AS c_{name}"


_PAIRS = f"""WITH e AS ({_ENTITIES}),
a AS (SELECT report_id, CASE WHEN "Name" LIKE '%, %' THEN split_part(lower("Name"), ', ', 2) || ' ' || split_part(lower("Name"), ', ', 1) ELSE lower("Name") END AS a_name, substr("Zipcode", 1, 5) AS a_zip,
  CASE WHEN lower("Gender") IN ('f', 'female') THEN 'Female' WHEN lower("Gender") IN ('m', 'male') THEN 'Male' END AS a_gender, "BirthDate" AS a_birth FROM e),
b AS (SELECT person_id, lower(name) AS b_name, zipcode AS b_zip, gender AS b_gender, CAST(birth_date AS VARCHAR) AS b_birth FROM ({synth.PERSONS}) p)
SELECT report_id, person_id, {_lvl("name", 2)}, {_lvl("zip", 1)}, {_lvl("gender", 0)}, {_lvl("birth", 1)} FROM (SELECT a.*, b.* FROM a JOIN b ON a_zip = b_zip UNION SELECT a.*, b.* FROM a JOIN b ON a_birth = b_birth) j"""
query("link_candidate_pairs", _PAIRS)(pairs)


@query("link_pattern_counts", f"SELECT {', '.join(_NAMES)}, count(*) AS pairs FROM ({_PAIRS}) q GROUP BY {', '.join(_NAMES)}")
def link_pattern_counts(spark, d):
    return linking.pattern_counts(pairs(spark, d), _NAMES)


_W = {2: 4, 1: 2, 0: -3}


@query("link_match_weights", f"SELECT report_id, person_id, CAST({' + '.join(f'CASE {n} WHEN 2 THEN 4 WHEN 1 THEN 2 WHEN 0 THEN -3 ELSE 0 END' for n in _NAMES)} AS DOUBLE) AS weight FROM ({_PAIRS}) q")
def link_match_weights(spark, d):
    import numpy as np

    u = np.full((4, 3), 0.25)
    m = u * 2.0 ** np.array([[_W[0], _W[1], _W[2]]] * 4)
    model = linking.LinkageModel(_NAMES, m, u, 0.1)
    return pairs(spark, d).select("report_id", "person_id", model.weight().alias("weight"))


@query("link_em")
def link_em(spark, d):
    """Pairs are formed twice, for their patterns and for the best ones, and kept nowhere; the entities are stored."""
    p = pairs(spark, d, stored)
    model = linking.fit_em(linking.pattern_counts(p, _NAMES), _NAMES)
    return linking.best_match(model.decide(p, 3.0, -3.0), "report_id", "person_id").select("report_id", "person_id", "weight")


@query("link_em_quality")
def link_em_quality(spark, d):
    truth = synth.reports(spark, d).select("report_id", F.col("person_id").alias("truth"))
    got = link_em(spark, d).join(truth, "report_id")
    return got.agg(F.count("*").alias("linked"), F.count_if(F.col("person_id") == F.col("truth")).alias("right"))


_SPANSQL = f"SELECT DISTINCT doc_id, label, value FROM ({_DOC_SPANS}) s"


@query("link_components_docs", f"WITH RECURSIVE v AS MATERIALIZED ({_SPANSQL}), e AS MATERIALIZED (SELECT DISTINCT a.doc_id AS x, b.doc_id AS y FROM v a JOIN v b ON a.label = b.label AND a.value = b.value), r AS (SELECT x, y FROM e UNION SELECT r.x, e.y FROM r JOIN e ON r.y = e.x) SELECT x AS doc_id, min(y) AS component FROM r GROUP BY 1")
def link_components_docs(spark, d):
    return linking.shared_identifier_components(doc_spans(spark, d), "doc_id")


_VALUES = f"""WITH e AS ({_ENTITIES}), p AS ({synth.PERSONS}), l AS (SELECT person_id, e.* FROM e JOIN p ON "RecordNo" = record_no),
v AS (SELECT person_id, 'Name' AS attribute, CASE WHEN "Name" LIKE '%, %' THEN split_part(lower("Name"), ', ', 2) || ' ' || split_part(lower("Name"), ', ', 1) ELSE lower("Name") END AS value FROM l
 UNION ALL SELECT person_id, 'Zipcode', substr("Zipcode", 1, 5) FROM l UNION ALL SELECT person_id, 'Gender', CASE WHEN lower("Gender") IN ('f', 'female') THEN 'Female' ELSE 'Male' END FROM l WHERE "Gender" IS NOT NULL UNION ALL SELECT person_id, 'Age', "Age" FROM l),
c AS (SELECT person_id, attribute, value, count(*) AS n FROM v WHERE value IS NOT NULL GROUP BY 1, 2, 3),
w AS (SELECT person_id, attribute, value FROM (SELECT *, row_number() OVER (PARTITION BY person_id, attribute ORDER BY n DESC, value) AS r FROM c) WHERE r = 1)"""
_ATTRS = ("Name", "Zipcode", "Gender", "Age")


def resolved(spark, d):
    linked = linking.attach(entities(spark, d), synth.persons(spark, d).select("person_id", "record_no"), "RecordNo", "record_no")
    norm = linked.select("person_id", *(linking.normalize(a, F.col(a)).alias(a) for a in _ATTRS))
    return linking.resolve(norm.unpivot("person_id", list(_ATTRS), "attribute", "value").where("value IS NOT NULL"), "person_id")


@query("link_resolved_view", f"{_VALUES} SELECT person_id, attribute, value FROM w")
def link_resolved_view(spark, d):
    return resolved(spark, d)


@query("identifier_view", f"{_VALUES} SELECT person_id, " + ", ".join(f"max(value) FILTER (WHERE attribute = '{a}') AS \"{a}\"" for a in _ATTRS) + " FROM w GROUP BY 1")
def identifier_view(spark, d):
    return linking.identifier_view(resolved(spark, d), "person_id", _ATTRS)


_IDS = ("Name", "RecordNo", "AccountNo", "Address")


def _entity_values(spark, d):
    cols = {"Name": "name", "RecordNo": "record_no", "AccountNo": "account_no", "Address": "address"}
    return synth.persons(spark, d).select(F.col("person_id").alias("entity_id"), *(F.col(c).alias(n) for n, c in cols.items())).unpivot("entity_id", list(cols), "label", "value")


def _rules_and_lookup(docs):
    """Record and account numbers by rule, other identifiers by what is known of the linked entity."""
    by_rule = rules.find(docs, "report_id", tuple(r for r in rules.REPORT_PACK if r.label in ("RecordNo", "AccountNo"))).select("report_id", "label", "value")
    return by_rule.unionByName(linking.lookup(docs, "report_id")).distinct()


_ROUND1 = "SELECT report_id, 'RecordNo' AS label, unnest(regexp_extract_all(text, 'MR-[0-9]{2}-[0-9]{6}')) AS value FROM r UNION SELECT report_id, 'AccountNo', unnest(regexp_extract_all(text, 'AC[0-9]{7}')) FROM r"
_EV = " UNION ALL ".join(f"SELECT person_id, '{n}' AS label, {c} AS value FROM p" for n, c in (("Name", "name"), ("RecordNo", "record_no"), ("AccountNo", "account_no"), ("Address", "address")))


def _round(n):
    """One more extraction, from what the round before linked."""
    link = f"l{n} AS MATERIALIZED (SELECT report_id, min(person_id) AS person_id FROM s{n - 1} JOIN ev USING (label, value) WHERE label IN ('RecordNo', 'AccountNo') GROUP BY 1)"
    return f"{link}, s{n} AS MATERIALIZED (SELECT * FROM s0 UNION SELECT r.report_id, label, value FROM l{n} JOIN ev USING (person_id) JOIN r ON r.report_id = l{n}.report_id WHERE contains(text, value))"


_FEEDBACK = f"WITH r AS MATERIALIZED ({synth.REPORTS}), p AS MATERIALIZED ({synth.PERSONS}), ev AS MATERIALIZED ({_EV}), s0 AS MATERIALIZED ({_ROUND1}), {_round(1)}, {_round(2)} SELECT * FROM s2"


@query("feedback_spans", _FEEDBACK)
def feedback_spans(spark, d):
    """Spans when extraction and linking have settled."""
    got = linking.feedback_loop(synth.reports(spark, d), "report_id", _rules_and_lookup, _entity_values(spark, d))
    return got.spans.select("report_id", "label", "value")


@query("feedback_rounds")
def feedback_rounds(spark, d):
    got = linking.feedback_loop(synth.reports(spark, d), "report_id", _rules_and_lookup, _entity_values(spark, d))
    return spark.createDataFrame([(i, n, got.settled) for i, n in enumerate(got.counts)], "round int, spans long, settled boolean")


@query("hetero_view", "SELECT 'persons' AS source, count(*) AS n FROM customer UNION ALL SELECT 'suppliers', count(*) FROM supplier UNION ALL SELECT 'reports', count(*) FROM orders UNION ALL SELECT 'documents', count(*) FROM documents UNION ALL SELECT 'turns', count(*) FROM conversations UNION ALL SELECT 'pages', count(*) FROM pages")
def hetero_view(spark, d):
    parts = [("persons", "customer"), ("suppliers", "supplier"), ("reports", "orders"), ("documents", "documents"), ("turns", "conversations"), ("pages", "pages")]
    frames = [load(spark, d, t).agg(F.count("*").alias("n")).select(F.lit(n).alias("source"), "n") for n, t in parts]
    out = frames[0]
    for f in frames[1:]:
        out = out.unionByName(f)
    return out


# ---- from texts to released texts -------------------------------------------------------------------------------


def _by_rules(docs):
    return rules.resolve_overlaps(rules.find(docs, "report_id", rules.REPORT_PACK), "report_id")


def _integrated(spark, d, option, **options):
    docs = synth.reports(spark, d).select("report_id", "text")
    return integrated.deidentify(docs, "report_id", synth.persons(spark, d), _by_rules, option, **options)


def _new(actions):
    return lambda label, e: {"remove": "''", "mask": f"regexp_replace({e}, '[A-Za-z0-9]', '*', 'g')", "keep": e}[actions[label]]


@query("integrated_full", synth.piecewise(_new(policy.LABEL_POLICY.actions("full"))))
def integrated_full(spark, d):
    """Texts rewritten from what the rules find in them; SQL rewrites from the known pieces."""
    return _integrated(spark, d, "full").texts


@query("integrated_partial", synth.piecewise(_new(policy.LABEL_POLICY.actions("partial"))))
def integrated_partial(spark, d):
    return _integrated(spark, d, "partial").texts


def _linked_sql():
    """Entities of the reports by record number, then by account number, then on their own; and the identifier view."""
    return f"""g AS MATERIALIZED ({synth.GOLD}), ps AS MATERIALIZED ({synth.PERSONS}),
e AS MATERIALIZED (SELECT r.o_orderkey AS report_id, {_PIVOT} FROM orders r LEFT JOIN g ON g.report_id = r.o_orderkey GROUP BY 1),
l AS MATERIALIZED (SELECT e.*, coalesce(a.person_id, b.person_id) AS pid, CASE WHEN coalesce(a.person_id, b.person_id) IS NULL THEN 't:' || report_id ELSE 'p:' || coalesce(a.person_id, b.person_id) END AS entity
  FROM e LEFT JOIN ps a ON a.record_no = "RecordNo" LEFT JOIN (SELECT account_no, min(person_id) AS person_id FROM ps GROUP BY 1) b ON b.account_no = "AccountNo"),
iv AS MATERIALIZED (SELECT DISTINCT entity, ps.age, ps.gender, ps.zipcode, ps.diagnosis FROM l JOIN ps ON pid = person_id
  UNION ALL SELECT entity, CAST("Age" AS INT), CASE WHEN lower("Gender") IN ('f', 'female') THEN 'Female' WHEN lower("Gender") IN ('m', 'male') THEN 'Male' END, substr("Zipcode", 1, 5), "Diagnosis" FROM l WHERE pid IS NULL)"""


_CODED_VIEW = "SELECT entity, age AS a, CASE gender WHEN 'Male' THEN 1 WHEN 'Female' THEN 0 END AS s, CAST(zipcode AS INT) AS z, diagnosis AS sa FROM iv"
_FILLED = f"SELECT entity, coalesce(a, (SELECT min(a) - 1 FROM ({_CODED_VIEW}))) AS age, coalesce(s, -1) AS gender, coalesce(z, (SELECT min(z) - 1 FROM ({_CODED_VIEW}))) AS zipcode, sa FROM ({_CODED_VIEW}) w"
_GROUPED = mondrian.recursive_sql(_FILLED, QI, 5, 2, rounds=16, entity="entity")


def _released(label, e):
    if label in ("Age", "Zipcode", "Gender"):
        return f"CASE WHEN {e} = '' THEN '' ELSE coalesce(rel_{label.lower()}, '[{label}]') END"
    return f"CASE WHEN {e} = '' THEN '' ELSE '[{label}]' END" if label == "BirthDate" else _new(policy.LABEL_POLICY.actions("partial"))(label, e)


_RELEASED = f"""rel AS (SELECT c.entity, CAST(min(a) OVER w AS VARCHAR) || '-' || CAST(max(a) OVER w AS VARCHAR) AS rel_age, CAST(min(z) OVER w AS VARCHAR) || '-' || CAST(max(z) OVER w AS VARCHAR) AS rel_zipcode,
  CASE WHEN min(s) OVER w <> max(s) OVER w THEN '*' WHEN min(s) OVER w = 1 THEN 'Male' WHEN min(s) OVER w = 0 THEN 'Female' END AS rel_gender FROM ({_CODED_VIEW}) c JOIN grp ON grp.entity = c.entity WINDOW w AS (PARTITION BY grp.g))"""


@query("integrated_statistical", f"WITH {_linked_sql()}, grp AS MATERIALIZED ({_GROUPED}), {_RELEASED} {synth.piecewise(_released, 'JOIN (SELECT report_id AS rid, entity FROM l) lk ON lk.rid = o_orderkey LEFT JOIN rel ON rel.entity = lk.entity')}")
def integrated_statistical(spark, d):
    """The released intervals of each report's entity, put back into its text."""
    return _integrated(spark, d, "statistical", principle=mondrian.Principle(5, 2)).texts


@query("integrated_statistical_full_domain")
def integrated_statistical_full_domain(spark, d):
    return _integrated(spark, d, "statistical", principle=mondrian.Principle(5, 2), algorithm="full_domain", hierarchies=PERSON_HIERARCHIES).texts


@query("integrated_view", f"WITH {_linked_sql()} SELECT entity, age, gender, zipcode, diagnosis FROM iv")
def integrated_view(spark, d):
    """The identifier view over extracted spans and person records."""
    return _integrated(spark, d, "full").view


@query("integrated_leak", f"WITH t AS ({synth.piecewise(_new(policy.LABEL_POLICY.actions('full')))}), g AS ({synth.GOLD}) SELECT label, count(*) AS values, count(*) FILTER (WHERE contains(text, value)) AS readable FROM g JOIN t ON g.report_id = t.report_id WHERE label IN ('Name', 'RecordNo', 'AccountNo', 'Address') GROUP BY 1")
def integrated_leak(spark, d):
    """Known identifiers that can still be read after rewriting from extracted spans."""
    return measures.leak_rate(integrated_full(spark, d), synth.gold(spark, d), ["Name", "RecordNo", "AccountNo", "Address"])


@query("integrated_unlinked", f"WITH {_linked_sql()} SELECT (SELECT count(*) FROM iv) AS entities, (SELECT count(*) FROM e) AS entities_unlinked, (SELECT count(DISTINCT pid) FROM l) AS persons")
def integrated_unlinked(spark, d):
    """Entities with data linking, without it (every report for itself), and the persons behind them."""
    docs, p = synth.reports(spark, d).select("report_id", "text"), synth.persons(spark, d)
    found = stored(linking.link_by_report(_by_rules(docs), synth.LABELS))
    found = docs.select("report_id").join(found, "report_id", "left")
    counts = []
    for known, name in ((p, "entities"), (p.limit(0), "entities_unlinked")):
        counts.append(integrated.link_entities(found, known, "report_id").agg(F.count_distinct("entity").alias(name), F.count_distinct("person_id").alias("persons")))
    return counts[0].crossJoin(counts[1].drop("persons")).select("entities", "entities_unlinked", "persons")


# ---- learned extraction -----------------------------------------------------------------------------------------


#: Reports that the models are trained on, and those that the annotation cycle tags by hand (batches of 20, three rounds).
TRAIN_REPORTS, BATCH, ROUNDS = 400, 20, 3


def _split(spark, d, sample=TRAIN_REPORTS):
    """Training reports, all other reports, and the gold spans of either.

    Training: the `sample` reports of least id hash, none from the fifth of the hashes that is always held out; they and
    their spans are stored. Every report that is not trained on is held out, whatever the size of the table: these and
    their spans are made where they are read, and not stored. Orders are dealt over all cores, as tagging costs far more
    than reading: the file of a middling table is one partition.
    """
    h = F.xxhash64("report_id")
    may = F.pmod(h, F.lit(5)) > 0
    r, g = synth.reports(spark, d, spread).select("report_id", "text"), synth.gold(spark, d)
    cut = r.where(may).select(h.alias("h")).orderBy("h").limit(sample).agg(F.max("h")).first()[0]
    mine = may & (h <= F.lit(cut)) if cut is not None else F.lit(False)
    return stored(r.where(mine)), r.where(~mine), stored(g.where(mine)), g.where(~mine)


def _crf(spark, d, decode, transitions=True, registry=None, rounds=12):
    reg = registry or FeatureRegistry()
    train, held, gold, truth = _split(spark, d)
    m = crf.fit(crf.sequences(train, "report_id", reg, gold=gold, labels=LABELS), LABELS, most_rounds=rounds, transitions=transitions)
    return measures.span_scores(crf.tag(held, "report_id", m, reg, decode), truth)


@query("crf_train_report")
def crf_train_report(spark, d):
    return _crf(spark, d, "posterior")


@query("crf_viterbi_report")
def crf_viterbi_report(spark, d):
    return _crf(spark, d, "viterbi")


@query("maxent_report")
def maxent_report(spark, d):
    return _crf(spark, d, "posterior", transitions=False)


@query("feature_ablation")
def feature_ablation(spark, d):
    """One model with all features and one without each of them; all of them tag in one pass."""
    train, held, gold, truth = _split(spark, d)

    def model(drop):
        reg = FeatureRegistry()
        if drop:
            reg.disable(drop)
        return crf.fit(crf.sequences(train, "report_id", reg, gold=gold, labels=LABELS), LABELS, most_rounds=12), reg

    models = {"": model("")}
    with ThreadPoolExecutor(4) as pool:  # their jobs are small and do not depend on each other
        names = FeatureRegistry().spec()
        models |= zip(names, pool.map(model, names), strict=True)
    scores = measures.span_scores_each(crf.tag_each(held, "report_id", models), truth, "model", list(models))
    return scores.where("label = 'ALL'").select("label", "tp", "fp", "fn", "precision", "recall", "f1", F.col("model").alias("dropped"))


@query("crf_linked_features")
def crf_linked_features(spark, d):
    """The learned tagger in the feedback loop: linked values of a report's entity are features of its tokens."""
    reg = FeatureRegistry().with_linked()
    train, held, gold, truth = _split(spark, d)
    values = stored(_entity_values(spark, d))
    named = values.where(F.col("label").isin("RecordNo", "AccountNo"))

    def known(docs, spans):
        linked = spans.join(named, ["label", "value"]).groupBy("report_id").agg(F.min("entity_id").alias("entity_id"))
        return docs.join(linking.known_values(linked, values, "report_id"), "report_id", "left")

    # as a text is seen before anything is known of its entity, and as it is seen after
    both = known(train, gold).unionByName(train.withColumn("known", F.lit(None).cast("array<struct<label:string,value:string>>")))
    m = crf.fit(crf.sequences(both, "report_id", reg, gold=gold, labels=LABELS), LABELS, most_rounds=12)
    got = linking.feedback_loop(held, "report_id", lambda docs: crf.tag(docs, "report_id", m, reg), values, most_rounds=4)
    return measures.span_scores(got.spans, truth)


@query("integrated_learned")
def integrated_learned(spark, d):
    """The whole path with the learned tagger on the reports it was not trained on: identifiers that stay readable."""
    reg = FeatureRegistry()
    train, held, gold, truth = _split(spark, d)
    m = crf.fit(crf.sequences(train, "report_id", reg, gold=gold, labels=LABELS), LABELS, most_rounds=12)
    out = integrated.deidentify(held, "report_id", synth.persons(spark, d), lambda docs: crf.tag(docs, "report_id", m, reg), "statistical", mondrian.Principle(5, 2))
    return measures.leak_rate(out.texts, truth, list(_IDS))


@query("svm_binary_report")
def svm_binary_report(spark, d):
    train, held, gold, spans = _split(spark, d)
    got = crf.binary_svm_spans(train, held, "report_id", FeatureRegistry(), gold)
    inside = tokenize(held, "report_id", within=spans).select("report_id", "start", "stop").withColumn("label", F.lit("PROTECTED"))
    return measures.span_scores(got, inside)


@query("svm_embeddings")
def svm_embeddings(spark, d):
    from pyspark.ml.classification import LinearSVC
    from pyspark.ml.functions import array_to_vector

    e = load(spark, d, "embeddings").select("vec_id", array_to_vector(F.col("embedding").cast("array<double>")).alias("features"), (F.col("label") == 0).cast("double").alias("label"))
    m = LinearSVC(maxIter=20).fit(e.where("vec_id % 5 <> 0"))
    return m.transform(e.where("vec_id % 5 = 0")).groupBy("label", "prediction").agg(F.count("*").alias("n"))


@query("annotation_curve")
def annotation_curve(spark, d):
    """Only the reports tagged by hand are bounded; each round tags and scores every other report."""
    reports, held, gold, truth = _split(spark, d, BATCH * ROUNDS)
    out = annotation.run_loop(reports, gold.unionByName(truth), held, LABELS, BATCH, ROUNDS, selector="least_confidence", truth=truth)
    return spark.createDataFrame([tuple(int(v) for v in r.values()) for r in out], "round int, tagged int, added long, removed long, relabelled long, f1 long")
