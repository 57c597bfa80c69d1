"""Personal data by candidate generation and gradient boosting, in DataFrame functions only.

Generators with high recall propose spans, which may overlap: four base kinds with fixed rules, whose matches
always stay, and wider forms (obfuscated addresses, phone numbers without a plus, version-6 addresses, national
and bank numbers, secrets). Boosted trees score each wider candidate by its format and its context; the trees
are fitted on invented snippets (a fixed number of them, made here by rule) and compiled into one column
expression, so that scoring stays inside the plan. Each kind has its own threshold, calibrated on held-out
snippets to a stated precision.

Defined results: null text is taken as empty and has no spans; repeated rows each give a row; offsets are code
points from 0, end exclusive; other columns are ignored (detection) or kept (redaction), whatever their names.
"""

from __future__ import annotations

import random
from dataclasses import dataclass

import numpy as np
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from deid_engine.llm.arrays import let, prefix_maxima, prefix_sums

SPAN = "array<struct<kind:string,start:int,end:int,value:string>>"
#: The base kinds in their order. Starting only at the edge of a run of characters that may begin a
#: match (or where the last match ended) finds the same matches in linear time on long runs.
BASE = {
    "email": r"(?:(?<![A-Za-z0-9._%+-])|\G)[A-Za-z0-9._%+-]++@[A-Za-z0-9-]++(?:\.[A-Za-z0-9-]++)++",
    "ip": r"(?<![0-9])[0-9]++\.[0-9]++\.[0-9]++\.[0-9]++",
    "card": r"(?<![0-9])[0-9](?:[ -]?[0-9])++",
    "phone": r"\+[0-9][ ().0-9-]+[0-9]",
}
PRESENT = {"email": "@", "ip": r"[0-9]\.[0-9]+\.[0-9]", "card": r"[0-9](?:[ -]?[0-9]){11}", "phone": r"\+[0-9]"}
#: Wider generators: kind and pattern. Every pattern has a bounded or possessive body.
WIDE = {
    "email": r"(?<![A-Za-z0-9._%+-])[A-Za-z0-9._%+-]{1,64}+ ?[\[(]at[\])] ?[A-Za-z0-9-]{1,63}+(?: ?[\[(]dot[\])] ?[A-Za-z0-9-]{2,63}+){1,4}",
    "phone": r"(?<![0-9A-Za-z+.-])(?:\([0-9]{3}\) ?|[0-9]{3}[ .-])[0-9]{3}[ .-][0-9]{4}(?![0-9A-Za-z-])",
    "ipv6": r"(?<![0-9A-Fa-f:])(?:[0-9A-Fa-f]{1,4}:){3,7}[0-9A-Fa-f]{1,4}(?![0-9A-Fa-f:])",
    "national_id": r"(?<![0-9A-Za-z-])[0-9]{3}-[0-9]{2}-[0-9]{4}(?![0-9A-Za-z-])",
    "bank": r"(?<![0-9A-Za-z])[A-Z]{2}[0-9]{2}(?: ?[A-Z0-9]{4}){2,7}(?: ?[A-Z0-9]{1,3})?(?![0-9A-Za-z])",
    "secret": r"(?<![A-Za-z0-9_+/-])[A-Za-z0-9_+/-]{20,}+={0,2}(?![A-Za-z0-9_+/-])",
}
WIDE_PRESENT = r"[\[(]at[\])]|[0-9]{3}[ .-][0-9]{4}|[0-9A-Fa-f]:[0-9A-Fa-f]{1,4}:|[0-9]{3}-[0-9]{2}-[0-9]{4}|[A-Z]{2}[0-9]{2} ?[A-Z0-9]{4}|[A-Za-z0-9_+/-]{20}"
KINDS = [*BASE, *(k for k in WIDE if k not in BASE)]
CUES = {
    "email": r"(?i)mail|contact|write|reach",
    "phone": r"(?i)phone|tel|call|mobile|fax|cell|reach",
    "ipv6": r"(?i)\bip|host|addr|server|client|login",
    "national_id": r"(?i)ssn|social|security|national|\bid\b",
    "bank": r"(?i)iban|account|bank|transfer|pay",
    "secret": r"(?i)token|key|secret|passw|bearer|auth|cred",
}
FEATURES = ["kind", "length", "digits", "uppers", "distinct", "marks", "hexadecimal", "cue", "quoted", "before_word", "after_word", "lowers"]


def _matches(text: Column, kind: str, pattern: str) -> Column:
    """Leftmost non-overlapping matches with their code-point offsets."""
    build = lambda gaps, found: let(
        prefix_sums(F.zip_with(F.slice(gaps, 1, F.size(found)), found, lambda g, m: (F.length(g) + F.length(m)).cast("long"))),
        lambda before: F.transform(
            found,
            lambda m, i: F.struct(
                F.lit(kind).alias("kind"),
                (F.element_at(before, i + 1) + F.length(F.element_at(gaps, i + 1))).cast("int").alias("start"),
                (F.element_at(before, i + 1) + F.length(F.element_at(gaps, i + 1)) + F.length(m)).cast("int").alias("end"),
                m.alias("value"),
            ),
        ),
    )
    some = lambda found: F.when(F.size(found) > 0, let(F.split(text, pattern, -1), lambda gaps: build(gaps, found))).otherwise(F.array().cast(SPAN))
    return let(F.regexp_extract_all(text, F.lit(pattern), F.lit(0)), some)


def _valid(kind: str, value: Column) -> Column:
    digits = F.regexp_replace(value, "[^0-9]", "")
    octet = "0*(?:25[0-5]|2[0-4][0-9]|1?[0-9]?[0-9])"
    return {
        "email": F.lit(True),
        "ip": value.rlike(rf"^{octet}(?:\.{octet}){{3}}$"),
        "card": F.when(F.length(digits).between(12, 19), F.call_function("luhn_check", digits)).otherwise(F.lit(False)),
        "phone": F.length(digits).between(9, 15),
    }[kind]


def _keeps(kind: str):
    return lambda s: _valid(kind, s["value"])


def base_spans(text: Column) -> Column:
    """Spans of the four base kinds, by start and then kind as listed."""
    parts = []
    for kind, pattern in BASE.items():
        there = text.contains("@") if kind == "email" else text.rlike(PRESENT[kind])
        found = F.when(there, F.filter(_matches(text, kind, pattern), _keeps(kind)))
        parts.append(F.coalesce(found, F.array().cast(SPAN)))
    return in_order(F.concat(*parts))


def in_order(spans: Column) -> Column:
    keyed = F.transform(spans, lambda s: F.struct(s["start"].alias("start"), F.array_position(F.lit(KINDS), s["kind"]).alias("rank"), s["end"].alias("end"), s["kind"].alias("kind"), s["value"].alias("value")))
    return F.transform(F.array_sort(keyed), lambda s: F.struct(s["kind"].alias("kind"), s["start"].alias("start"), s["end"].alias("end"), s["value"].alias("value")))


def wide_candidates(text: Column) -> Column:
    every = F.concat(*(_matches(text, k, p) for k, p in WIDE.items()))
    return F.when(text.rlike(WIDE_PRESENT), every).otherwise(F.array().cast(SPAN))


def candidate_features(text: Column, s: Column) -> Column:
    """Format and context of one candidate as an array of doubles, in the order of FEATURES."""
    v = s["value"]
    before = F.substring(text, F.greatest(s["start"] - 23, F.lit(1)), F.least(s["start"], F.lit(24)))
    after = F.substring(text, s["end"] + 1, F.lit(4))
    n = F.greatest(F.length(v), F.lit(1))
    share = lambda cls: F.length(F.regexp_replace(v, f"[^{cls}]", "")) / n
    cue = F.lit(False)
    for kind, words in CUES.items():
        cue = cue | ((s["kind"] == kind) & before.rlike(words))
    number = lambda c: c.cast("double")
    return F.array(
        number(F.array_position(F.lit(KINDS), s["kind"])),
        number(F.length(v)),
        number(share("0-9")),
        number(share("A-Z")),
        number(F.size(F.array_distinct(F.split(v, ""))) / F.least(n, F.lit(24))),
        number(share(r" ()./:_+\\-")),
        number(v.rlike("^[0-9a-f]+$").cast("int")),
        number(cue.cast("int")),
        number((before.rlike("[\"'=:] ?$")).cast("int")),
        number(before.rlike("[A-Za-z0-9]$").cast("int")),
        number(after.rlike("^[A-Za-z0-9]").cast("int")),
        number(share("a-z")),
    )


# ---- the boosted trees -----------------------------------------------------------------------------------------


def invented_snippets(n: int = 1600, seed: int = 5) -> list[tuple[str, int, int, str]]:
    """(text, start, end, kind) with kind '' where the marked value is a look-alike and no personal data."""
    r = random.Random(seed)
    digits = lambda k: "".join(r.choice("0123456789") for _ in range(k))
    from_set = lambda cs, k: "".join(r.choice(cs) for _ in range(k))
    low, hexa, b64 = "abcdefghijklmnopqrstuvwxyz", "0123456789abcdef", "ABCDEFGHIJKLMNOPQRSTUVWXYZabcdefghijklmnopqrstuvwxyz0123456789"
    word = lambda: from_set(low, r.randint(2, 9))
    yes = [
        ("email", lambda: f"{word()} (at) {word()} (dot) com", ["mail me: ", "contact ", "write to ", ""]),
        ("email", lambda: f"{word()}[at]{word()}[dot]org", ["reach me at ", "e-mail ", ""]),
        ("phone", lambda: f"({digits(3)}) {digits(3)}-{digits(4)}", ["call ", "phone: ", "tel. ", ""]),
        ("phone", lambda: f"{digits(3)}-{digits(3)}-{digits(4)}", ["mobile ", "fax ", "call me on "]),
        ("ipv6", lambda: ":".join(from_set(hexa, 4) for _ in range(8)), ["host ", "from ip ", "login from "]),
        ("national_id", lambda: f"{digits(3)}-{digits(2)}-{digits(4)}", ["ssn ", "social security no. ", "national id: "]),
        ("bank", lambda: "DE" + digits(2) + "".join(" " + digits(4) for _ in range(4)) + " " + digits(2), ["iban ", "account ", "pay to "]),
        ("secret", lambda: from_set(hexa, 40), ['token = "', "secret: ", "api key = ", 'auth_token="']),
        ("secret", lambda: from_set(b64, r.randint(24, 60)), ["key=", "password: ", "bearer "]),
    ]
    no = [
        ("phone", lambda: f"{digits(3)}.{digits(3)}.{digits(4)}", ["version ", "sum of ", "build "]),
        ("ipv6", lambda: ":".join(digits(2) for _ in range(4)), ["at ", "lap time ", "ratio "]),
        ("national_id", lambda: f"{digits(3)}-{digits(2)}-{digits(4)}", ["part ", "item ", "catalogue "]),
        ("bank", lambda: "AB" + digits(2) + " " + from_set("ABCDEFGH", 4) + " " + from_set("ABCDEFGH", 4), ["model ", "", "THE "]),
        ("secret", lambda: from_set(low, r.randint(20, 40)), ["", "the ", "a "]),
        ("secret", lambda: "/".join(word() + word() for _ in range(4)), ["see ", "path ", "in "]),
        ("secret", lambda: "-" * r.randint(20, 60), ["", "\n"]),
        ("secret", lambda: "_".join(word() + word() for _ in range(4)), ["call ", "name "]),
        ("secret", lambda: "-".join(word() + word() for _ in range(4)), ["", "the "]),
        ("secret", lambda: digits(r.randint(20, 40)), ["number ", ""]),
        ("secret", lambda: from_set("A", r.randint(20, 80)), ["", "so "]),
        ("secret", lambda: from_set(hexa, 40), ["commit ", "sha1 ", "digest "]),
    ]
    out = []
    for i in range(n):
        good = i % 2 == 0
        kind, make, cues = (yes if good else no)[(i // 2) % len(yes if good else no)]
        head = " ".join(word() for _ in range(r.randint(0, 4))) + " " + r.choice(cues)
        value = make()
        tail = ('"' if head.endswith('"') else "") + r.choice([" ", ". ", ", "]) + word()
        out.append((head + value + tail, len(head), len(head) + len(value), kind if good else ""))
    return out


@dataclass
class Trees:
    """Boosted depth-two trees: (feature, cut, left feature, left cut, right feature, right cut, four leaf values)."""

    start: float
    trees: list[tuple]
    thresholds: dict[str, float]

    def score(self, f: Column) -> Column:
        total = F.lit(self.start)
        at = lambda k: F.element_at(f, k + 1)
        for a, ca, b, cb, c, cc, leaves in self.trees:
            total = total + F.when(at(a) <= ca, F.when(at(b) <= cb, leaves[0]).otherwise(leaves[1])).otherwise(F.when(at(c) <= cc, leaves[2]).otherwise(leaves[3]))
        return total

    def margins(self, x: np.ndarray) -> np.ndarray:
        total = np.full(len(x), self.start)
        for a, ca, b, cb, c, cc, v in self.trees:
            total += np.where(x[:, a] <= ca, np.where(x[:, b] <= cb, v[0], v[1]), np.where(x[:, c] <= cc, v[2], v[3]))
        return total


def _best_cut(x: np.ndarray, g: np.ndarray, h: np.ndarray) -> tuple[int, float]:
    best = (-1.0, 0, float("inf"))
    for f in range(x.shape[1]):
        order = np.argsort(x[:, f], kind="stable")
        v, gs, hs = x[order, f], np.cumsum(g[order]), np.cumsum(h[order])
        cut = np.flatnonzero(v[1:] > v[:-1])
        if len(cut):
            gl, hl = gs[cut], hs[cut]
            gain = gl**2 / (hl + 1) + (gs[-1] - gl) ** 2 / (hs[-1] - hl + 1)
            k = int(np.argmax(gain))
            if gain[k] > best[0]:
                best = (float(gain[k]), f, float((v[cut[k]] + v[cut[k] + 1]) / 2))
    return best[1], best[2]


def boost(x: np.ndarray, y: np.ndarray, rounds: int = 24, rate: float = 0.3) -> Trees:
    """Second-order boosting of the logistic loss."""
    p = min(max(float(y.mean()), 1e-3), 1 - 1e-3)
    model = Trees(float(np.log(p / (1 - p))), [], {})
    for _ in range(rounds):
        prob = 1 / (1 + np.exp(-model.margins(x)))
        g, h = y - prob, prob * (1 - prob)
        a, ca = _best_cut(x, g, h)
        left = x[:, a] <= ca
        sides, leaves = [], []
        for side in (left, ~left):
            f, c = _best_cut(x[side], g[side], h[side]) if side.any() else (0, float("inf"))
            sides += [f, c]
            low = side & (x[:, f] <= c)
            leaves += [float(rate * g[part].sum() / (h[part].sum() + 1)) for part in (low, side & ~low)]
        cuts = [1e300 if np.isinf(v) else v for v in (sides[1], sides[3])]
        model.trees.append((a, 1e300 if np.isinf(ca) else ca, sides[0], cuts[0], sides[2], cuts[1], leaves))
    return model


_FITTED: dict[tuple, Trees] = {}


def fit(spark: SparkSession, snippets: int = 1600, precision: float = 0.98) -> Trees:
    """Trees fitted on every second snippet; thresholds calibrated on the others."""
    if (snippets, precision) in _FITTED:
        return _FITTED[snippets, precision]
    rows = [(i, *s) for i, s in enumerate(invented_snippets(snippets))]
    df = spark.createDataFrame(rows, "i int, text string, s int, e int, kind string")
    c = df.select("i", "s", "e", F.col("kind").alias("truth"), "text", F.explode(wide_candidates(F.col("text"))).alias("c"))
    got = c.select("i", "truth", "s", "e", F.col("c.kind").alias("kind"), F.col("c.start").alias("cs"), F.col("c.end").alias("ce"), candidate_features(F.col("text"), F.col("c")).alias("f")).collect()
    got.sort(key=lambda r: (r["i"], r["kind"], r["cs"]))
    x = np.array([r["f"] for r in got], dtype=float)
    y = np.array([float(r["truth"] == r["kind"] and r["cs"] < r["e"] and r["ce"] > r["s"]) for r in got])
    half = np.array([(r["i"] // 2) % 2 == 0 for r in got])
    model = boost(x[half], y[half])
    m, yy, kinds = model.margins(x[~half]), y[~half], np.array([r["kind"] for r in got])[~half]
    for kind in WIDE:
        at = np.flatnonzero(kinds == kind)
        order = at[np.argsort(-m[at], kind="stable")]
        right = np.cumsum(yy[order]) / np.arange(1, len(order) + 1)
        good = np.flatnonzero(right >= precision)
        model.thresholds[kind] = float(max(m[order[good[-1]]], 0.0)) if len(good) else 1e9
    _FITTED[snippets, precision] = model
    return model


def all_spans(text: Column, base: Column, model: Trees) -> Column:
    """Base spans and the wider candidates that the trees accept and that overlap no base span."""

    def accepted(c: Column) -> Column:
        limit = F.lit(1e9)
        for kind, t in model.thresholds.items():
            limit = F.when(c["kind"] == kind, F.lit(t)).otherwise(limit)
        return let(candidate_features(text, c), model.score) >= limit

    clear = lambda c: ~F.exists(base, lambda b: (b["start"] < c["end"]) & (c["start"] < b["end"]))
    added = let(wide_candidates(text), lambda cs: F.when(F.size(cs) > 0, F.filter(cs, lambda c: clear(c) & accepted(c))).otherwise(F.array().cast(SPAN)))
    return in_order(F.concat(base, added))


def detect(docs: DataFrame) -> DataFrame:
    """doc_id, text (null: empty), base, spans (arrays of kind, start, end, value) for every row of docs."""
    model = fit(docs.sparkSession)
    plain = docs.select(F.col("doc_id").cast("long").alias("doc_id"), F.coalesce(F.col("text").cast("string"), F.lit("")).alias("text"))
    return plain.withColumn("base", base_spans(F.col("text"))).withColumn("spans", all_spans(F.col("text"), F.col("base"), model))


def _joined(spans: Column) -> Column:
    return F.array_join(F.transform(spans, lambda s: F.concat_ws(":", s["kind"], s["start"].cast("string"), s["end"].cast("string"))), ",")


def detection_digest(docs: DataFrame) -> DataFrame:
    """The contract's columns, and n_spans: the number of all spans."""
    d = detect(docs)
    count = lambda kind: F.size(F.filter(F.col("base"), lambda s: s["kind"] == kind)).cast("long").alias(f"n_{kind}")
    return d.select("doc_id", *(count(k) for k in BASE), F.sha2(_joined(F.col("base")), 256).alias("base_sha256"), _joined(F.col("spans")).alias("spans"), F.size("spans").cast("long").alias("n_spans"))


def redact(docs: DataFrame) -> DataFrame:
    """docs with every span of text replaced by its kind in brackets; overlapping spans become one.

    n_chars, where there is one, is set to the new length of a changed text.
    """
    model = fit(docs.sparkSession)
    text = F.coalesce(F.col("text"), F.lit(""))

    def rewritten(base: Column) -> Column:
        return let(all_spans(text, base, model), pieces)

    def pieces(spans: Column) -> Column:
        # a span that begins before an earlier one ends adds nothing but its reach
        before = prefix_maxima(F.transform(spans, lambda s: s["end"].cast("long")))
        reach = F.zip_with(spans, before, lambda s, b: F.struct(s["kind"].alias("kind"), s["start"].alias("start"), b.cast("int").alias("upto")))
        part = lambda s: F.concat(F.substring(text, s["upto"] + 1, F.greatest(s["start"] - s["upto"], F.lit(0))), F.when(s["start"] >= s["upto"], F.concat(F.lit("["), F.upper(s["kind"]), F.lit("]"))).otherwise(F.lit("")))
        last = F.coalesce(F.array_max(F.transform(spans, lambda s: s["end"])), F.lit(0))
        tail = F.substring(text, last + 1, F.length(text))
        return F.when(F.size(spans) > 0, F.concat(F.array_join(F.transform(reach, part), ""), tail))

    new = let(base_spans(text), rewritten)
    out = docs.withColumn("text", F.coalesce(new, F.col("text")))
    return out.withColumn("n_chars", F.length("text").cast("long")) if "n_chars" in docs.columns else out
