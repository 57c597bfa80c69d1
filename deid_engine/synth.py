"""Derived inputs: artificial persons, reports about them with known spans, and yearly releases.

The rules use integer arithmetic, date addition and string functions that Spark and DuckDB share, so each view is
one SQL text that either engine runs.
"""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from deid_engine.catalog import sql
from deid_engine.session import load

#: Invented name lists of the artificial persons.
GIVEN = "Ada,Bruno,Clara,Dario,Elsa,Felix,Greta,Hugo,Ines,Jonas,Karla,Lukas,Mina,Nils,Olga,Pavel"
FAMILY = "Abend,Birke,Conrad,Dorn,Eiche,Falke,Gruber,Hahn,Iser,Jung,Kranz,Linde,Moser,Nagel,Ostler,Pohl,Quandt,Rabe,Stern,Traut"
STREETS = "Mill Road,Oak Lane,Hill Street,Lake Way,Bridge Row,Park Close,Station Road,Church Lane,Market Street,River Walk,Garden Row,North Street"


def pick(values: str, index: str) -> str:
    return f"split_part('{values}', ',', CAST({index} AS INT) + 1)"


PERSONS = f"""
SELECT c_custkey AS person_id,
  {pick(GIVEN, "c_custkey % 16")} || ' ' || {pick(FAMILY, "CAST(floor(c_custkey / 16.0) AS BIGINT) % 20")} AS name,
  'MR-' || lpad(CAST(c_custkey % 97 AS STRING), 2, '0') || '-' || lpad(CAST(c_custkey AS STRING), 6, '0') AS record_no,
  CAST(c_custkey % 900 + 1 AS STRING) || ' ' || {pick(STREETS, "c_custkey % 12")} AS address,
  'AC' || lpad(CAST(c_custkey * 7919 % 1000003 AS STRING), 7, '0') AS account_no,
  DATE '1930-01-01' + CAST((c_custkey * 9973 + c_nationkey * 131) % 27000 AS INT) AS birth_date,
  CAST(2024 - year(DATE '1930-01-01' + CAST((c_custkey * 9973 + c_nationkey * 131) % 27000 AS INT)) AS INT) AS age,
  CASE WHEN (c_custkey * 31 + c_nationkey) % 2 = 0 THEN 'Male' ELSE 'Female' END AS gender,
  lpad(CAST(10000 + c_nationkey * 3000 + c_custkey * 271 % 3000 AS STRING), 5, '0') AS zipcode,
  n_name AS nation, r_name AS region, c_mktsegment AS diagnosis, c_acctbal AS balance
FROM customer JOIN nation ON c_nationkey = n_nationkey JOIN region ON n_regionkey = r_regionkey
"""

#: Pieces of a report in order: (label or '' for plain text, SQL expression), by template.
_AGE = "CAST(CASE WHEN o_orderkey % 19 = 0 THEN 1 ELSE 0 END + year(o_orderdate) - year(birth_date) AS STRING)"
_NAME = "CASE WHEN o_orderkey % 7 = 0 THEN upper(split_part(name, ' ', 2) || ', ' || split_part(name, ' ', 1)) ELSE name END"
_GENDER = "CASE WHEN o_orderkey % 4 = 2 THEN substr(gender, 1, 1) ELSE lower(gender) END"
_ZIP = "CASE WHEN o_orderkey % 13 = 0 THEN zipcode || '-' || lpad(CAST(o_orderkey % 10000 AS STRING), 4, '0') ELSE zipcode END"
_RECORD = "CASE WHEN o_orderkey % 11 = 0 THEN '' ELSE record_no END"
_ACCOUNT = "CASE WHEN o_orderkey % 17 = 0 THEN substr(account_no, 1, 7) || substr(account_no, 9, 1) || substr(account_no, 8, 1) ELSE account_no END"
_BORN = "CAST(birth_date AS STRING)"
_EVENT = "CAST(CAST(o_orderdate AS DATE) AS STRING)"
TEMPLATES = (
    (("", "'CLINICAL NOTE. '"), ("Age", _AGE), ("", "' year old '"), ("Gender", _GENDER), ("", "' with known '"), ("Diagnosis", "diagnosis"), ("", "' (record '"), ("RecordNo", _RECORD), ("", "', seen ' || " + _EVENT + " || '). Patient '"), ("Name", _NAME), ("", "' lives in zip '"), ("Zipcode", _ZIP), ("", "'.'")),
    (("", "'Referral of '"), ("Name", _NAME), ("", "', born '"), ("BirthDate", _BORN), ("", "', account '"), ("AccountNo", _ACCOUNT), ("", "'. The patient is a '"), ("Gender", _GENDER), ("", "' of '"), ("Age", _AGE), ("", "' years. Finding: '"), ("Diagnosis", "diagnosis"), ("", "'. Chart '"), ("RecordNo", _RECORD), ("", "'.'")),
    (("", "'Lab sheet '"), ("RecordNo", _RECORD), ("", "' / sex '"), ("Gender", _GENDER), ("", "' / age '"), ("Age", _AGE), ("", "' / zip '"), ("Zipcode", _ZIP), ("", "' / drawn ' || " + _EVENT + " || ' / name '"), ("Name", _NAME), ("", "' / result suggests '"), ("Diagnosis", "diagnosis"), ("", "' only'")),
    (("", "'Discharge letter. '"), ("Name", _NAME), ("", "' of '"), ("Address", "address"), ("", "', zip '"), ("Zipcode", _ZIP), ("", "', date of birth '"), ("BirthDate", _BORN), ("", "', was treated for '"), ("Diagnosis", "diagnosis"), ("", "' at age '"), ("Age", _AGE), ("", "'. Billing '"), ("AccountNo", _ACCOUNT), ("", "'.'")),
)
LABELS = ("Name", "Address", "BirthDate", "Age", "Zipcode", "RecordNo", "AccountNo", "Gender", "Diagnosis")

_JOINED = f"SELECT o_orderkey, o_custkey, o_orderdate, p.* FROM orders JOIN ({PERSONS}) p ON o_custkey = p.person_id"


def _text(template: int) -> str:
    return " || ".join(f"({expr})" for _, expr in TEMPLATES[template])


REPORTS = f"""
SELECT o_orderkey AS report_id, person_id, CAST(o_orderdate AS DATE) AS report_date, CAST(o_orderkey % 3 AS STRING) AS institution,
  CAST(o_orderkey % 4 AS INT) AS template_id,
  CASE o_orderkey % 4 WHEN 0 THEN {_text(0)} WHEN 1 THEN {_text(1)} WHEN 2 THEN {_text(2)} ELSE {_text(3)} END AS text
FROM ({_JOINED}) j
"""


def _gold() -> str:
    parts = []
    for t, pieces in enumerate(TEMPLATES):
        before: list[str] = []
        for label, expr in pieces:
            if label:
                start = "0" if not before else " + ".join(f"length({e})" for e in before)
                parts.append(f"SELECT o_orderkey AS report_id, CAST({start} AS INT) AS start, CAST({start} + length({expr}) AS INT) AS stop, '{label}' AS label, {expr} AS value FROM j WHERE o_orderkey % 4 = {t}")
            before.append(f"({expr})")
    return f"WITH j AS ({_JOINED}) SELECT * FROM ({' UNION ALL '.join(parts)}) u WHERE value <> ''"


GOLD = _gold()


def piecewise(replace, join: str = "") -> str:
    """SQL of the reports with each labelled piece replaced by replace(label, expression); join: more tables beside j."""
    made = [" || ".join(f"({expr if not label else replace(label, expr)})" for label, expr in pieces) for pieces in TEMPLATES]
    return f"SELECT o_orderkey AS report_id, CASE o_orderkey % 4 WHEN 0 THEN {made[0]} WHEN 1 THEN {made[1]} WHEN 2 THEN {made[2]} ELSE {made[3]} END AS text FROM ({_JOINED}) j {join}"


RELEASES = f"""
SELECT release_id, p.person_id, p.age, p.gender, p.zipcode, sensitive FROM (
  SELECT CAST(year(o_orderdate) AS INT) AS release_id, o_custkey, o_orderpriority AS sensitive,
    row_number() OVER (PARTITION BY year(o_orderdate), o_custkey ORDER BY o_orderdate DESC, o_orderkey DESC) AS rn
  FROM orders) o JOIN ({PERSONS}) p ON o_custkey = p.person_id WHERE rn = 1
"""
PRESENCE = f"SELECT p.person_id, e.user_id IS NOT NULL AS in_private FROM ({PERSONS}) p LEFT JOIN (SELECT DISTINCT user_id FROM events) e ON p.person_id = e.user_id"


def persons(spark: SparkSession, sf_dir: str) -> DataFrame:
    return sql(spark, sf_dir, PERSONS)


def reports(spark: SparkSession, sf_dir: str, deal: Callable[[DataFrame, str], DataFrame] | None = None) -> DataFrame:
    """deal: how the orders are dealt out by their key before reports are made of them."""
    return sql(spark, sf_dir, REPORTS, **({"orders": deal(load(spark, sf_dir, "orders"), "o_orderkey")} if deal else {}))


def gold(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The rows of GOLD in one pass over the reports: their pieces as columns, and where each begins as a running sum."""
    most = max(map(len, TEMPLATES))
    case = lambda parts: "CASE o_orderkey % 4 " + " ".join(f"WHEN {n} THEN {x}" for n, x in enumerate(parts)) + " END"
    padded = [[*pieces, *[("", "''")] * (most - len(pieces))] for pieces in TEMPLATES]
    values = ", ".join(f"{case([f'({pieces[k][1]})' for pieces in padded])} AS v{k}" for k in range(most))
    out = sql(spark, sf_dir, f"SELECT o_orderkey AS report_id, o_orderkey % 4 AS t, {values} FROM ({_JOINED}) j")
    out = out.withColumn("a0", F.lit(0))
    for k in range(1, most):
        out = out.withColumn(f"a{k}", F.col(f"a{k - 1}") + F.length(f"v{k - 1}"))
    labels = [f"CASE t {' '.join(f'WHEN {n} THEN {chr(39)}{pieces[k][0]}{chr(39)}' for n, pieces in enumerate(padded))} END" for k in range(most)]
    named = [k for k in range(most) if any(pieces[k][0] for pieces in padded)]
    each = ", ".join(f"named_struct('start', a{k}, 'stop', a{k} + length(v{k}), 'label', {labels[k]}, 'value', v{k})" for k in named)
    return out.selectExpr("report_id", f"inline(array({each}))").where("label <> '' AND value <> ''")


def releases(spark: SparkSession, sf_dir: str) -> DataFrame:
    return sql(spark, sf_dir, RELEASES)


def presence(spark: SparkSession, sf_dir: str) -> DataFrame:
    return sql(spark, sf_dir, PRESENCE)
