"""Hierarchical language identification: the family first, then one-versus-one linear SVMs within it.

Features are hashed byte n-grams (1 to 4, ASCII lower-cased, a blank around each text), scored as weights summed
over all positions of the whole text divided by their number, so a text of any length is one pass over its bytes.
Families are told apart by one linear SVM each (against the rest); each pair of languages inside a family has an
SVM of its own, and the language with most pairwise wins (then the larger margins) is predicted.

Learning uses at most `per_language` labelled rows a language, those of smallest id hash; their sparse features
are built on the executors, and only they reach the driver. lang, source and doc_id are no inputs of a prediction.

Defined results: null text, text without a letter, or no labelled row at all gives `und` with score 0; repeated
rows each give a row; other columns are ignored, whatever their names.
"""

from __future__ import annotations

from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
import regex
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from deid_engine.llm.common import sliced, text_offsets
from deid_engine.session import ship_package

#: Which language belongs to which family; a language not listed is a family of its own.
FAMILIES = {
    "germanic": ("en", "de", "nl", "sv", "da", "no", "is"),
    "romance": ("fr", "es", "it", "pt", "ro", "ca"),
    "slavic": ("ru", "uk", "pl", "cs", "sk", "bg", "sr", "hr"),
    "uralic": ("fi", "et", "hu"),
}
ORDERS, BITS = (1, 2, 3, 4), 14
DIMS = len(ORDERS) << BITS
_LOWER = np.arange(256, dtype=np.uint8)
_LOWER[65:91] += 32
_LETTER = regex.compile(r"\p{L}")


def family_of(lang: str) -> str:
    return next((f for f, langs in FAMILIES.items() if lang in langs), f"only:{lang}")


def gram_indices(raw: np.ndarray, off: np.ndarray) -> tuple[list[np.ndarray], np.ndarray]:
    """Per order the feature index at each byte of the padded texts (DIMS where a gram would cross texts), and the offsets."""
    n = len(off) - 1
    pad = off + np.arange(n + 1)
    size = np.diff(off)
    buf = np.full(int(pad[-1]) + 4, 32, dtype=np.uint8)
    buf[np.arange(len(raw)) + np.repeat(np.arange(n), size) + 0] = _LOWER[raw]
    wide = buf.astype(np.uint32)
    total = int(pad[-1])
    out, h = [], np.zeros(total, dtype=np.uint32)
    for k, order in enumerate(ORDERS):
        h = (h + wide[order - 1 : order - 1 + total]) * np.uint32(0x9E3779B1)
        idx = ((h ^ (h >> np.uint32(15))) >> np.uint32(3)).astype(np.int32) & ((1 << BITS) - 1)
        idx += k << BITS
        for back in range(order - 1):
            at = pad[1:] - 1 - back
            idx[at[at >= pad[:-1]]] = DIMS
        out.append(idx)
    return out, pad


@dataclass
class Hierarchy:
    """weights: DIMS + 1 by column; columns: first the families, then the pairs (a, b), positive for a."""

    families: list[str]
    members: dict[str, list[str]]
    pairs: list[tuple[str, str]]
    weights: np.ndarray
    bias: np.ndarray
    scale: np.ndarray

    def predict(self, texts: pa.Array) -> tuple[list[str], np.ndarray]:
        raw, off = text_offsets(texts)
        n = len(texts)
        grams, pad = gram_indices(raw, off)
        rows = np.diff(pad)
        count = np.maximum(1, sum(np.maximum(0, rows - k + 1) for k in ORDERS))
        margin = np.empty((n, len(self.bias)))
        for c in range(len(self.bias)):
            w = self.weights[:, c]
            acc = w[grams[0]]
            for g in grams[1:]:
                acc += w[g]
            margin[:, c] = (np.add.reduceat(acc, pad[:-1], dtype=np.float64) / count + self.bias[c]) * self.scale[c]
        letter = np.zeros(256, dtype=np.int64)
        letter[[*range(65, 91), *range(97, 123)]] = 1
        some = np.concatenate([[0], np.cumsum(letter[raw])])
        has = some[off[1:]] > some[off[:-1]]
        for i in np.flatnonzero(~has & (np.diff(off) > 0)):
            has[i] = bool(_LETTER.search(texts[int(i)].as_py()))
        prob = 1 / (1 + np.exp(-np.clip(margin, -30, 30)))
        best = np.argmax(margin[:, : len(self.families)], axis=1)
        lang, score = np.full(n, "und", dtype=object), np.zeros(n)
        for f, name in enumerate(self.families):
            at = np.flatnonzero(has & (best == f))
            langs = self.members[name]
            wins, near = np.zeros((len(at), len(langs))), np.ones((len(at), len(langs)))
            for p, (a, b) in enumerate(self.pairs):
                if a in langs and b in langs:
                    pr = prob[at, len(self.families) + p]
                    for x, q in ((langs.index(a), pr), (langs.index(b), 1 - pr)):
                        wins[:, x] += (q > 0.5) + q / 1000
                        near[:, x] = np.minimum(near[:, x], q)
            pick = np.argmax(wins, axis=1) if len(at) else np.zeros(0, int)
            lang[at] = np.array(langs, dtype=object)[pick]
            score[at] = prob[at, f] * near[np.arange(len(at)), pick]
        return lang.tolist(), score


def _svm(rows: list[tuple[np.ndarray, np.ndarray]], y: np.ndarray, epochs: int = 12, reg: float = 1e-4) -> tuple[np.ndarray, float, float]:
    """Linear SVM by averaged sub-gradient steps on sparse rows; weights, bias and the scale of its margins."""
    w, total, b, total_b = np.zeros(DIMS), np.zeros(DIMS), 0.0, 0.0
    rng = np.random.default_rng(7)
    gain = 1.0 / np.mean([np.dot(v, v) for _, v in rows])
    share = {1: 0.5 / max(1, (y > 0).sum()), -1: 0.5 / max(1, (y < 0).sum())}
    t = 0
    for epoch in range(epochs):
        for i in rng.permutation(len(rows)):
            t += 1
            idx, val = rows[i]
            if y[i] * (w[idx] @ val + b) < 1:
                step = gain * y[i] * share[int(y[i])] * len(rows) / (1 + reg * t)
                w[idx] += step * val
                b += 0.1 * step / gain
        total += w
        total_b += b
    w, b = total / epochs, total_b / epochs
    margins = np.array([abs(w[i] @ v + b) for i, v in rows])
    return w, b, 3.0 / max(1e-9, float(np.median(margins)))


def train(rows: list[tuple[str, np.ndarray, np.ndarray]]) -> Hierarchy | None:
    """rows: (lang, feature indices, their frequencies)."""
    if not rows:
        return None
    langs = sorted({r[0] for r in rows})
    families = sorted({family_of(x) for x in langs})
    members = {f: [x for x in langs if family_of(x) == f] for f in families}
    pairs = [(a, b) for f in families for i, a in enumerate(members[f]) for b in members[f][i + 1 :]]
    cols = []
    data = [(i, v) for _, i, v in rows]
    for f in families:
        y = np.array([1 if family_of(r[0]) == f else -1 for r in rows])
        cols.append(_svm(data, y) if len(families) > 1 else (np.zeros(DIMS), 1.0, 10.0))
    for a, b in pairs:
        at = [k for k, r in enumerate(rows) if r[0] in (a, b)]
        cols.append(_svm([data[k] for k in at], np.array([1 if rows[k][0] == a else -1 for k in at])))
    weights = np.zeros((DIMS + 1, len(cols)), dtype=np.float32)
    for c, (w, _, _) in enumerate(cols):
        weights[:DIMS, c] = w
    return Hierarchy(families, members, pairs, np.asfortranarray(weights), np.array([c[1] for c in cols]), np.array([c[2] for c in cols]))


def id_remainder(doc_id: Column) -> Column:
    return F.crc32(doc_id.cast("string")) % 4


def training_rows(docs: DataFrame, per_language: int = 400) -> list[tuple[str, np.ndarray, np.ndarray]]:
    """Sparse features of at most per_language labelled rows of each language, of smallest id hash."""
    ship_package(docs.sparkSession)
    order = F.xxhash64(F.col("doc_id"), F.lit(17))
    usable = F.col("lang").isNotNull() & (id_remainder(F.col("doc_id")) != 2)
    counts = {r["lang"]: r["count"] for r in docs.where(usable).groupBy("lang").count().collect()}
    if not counts:
        return []
    parts, keep = 1 << 20, F.lit(False)
    for lang, n in counts.items():
        part = parts if n <= 2 * per_language else int(parts * min(1.0, 1.5 * per_language / n)) + 1
        keep = keep | ((F.col("lang") == lang) & (F.pmod(order, F.lit(parts)) < part))
    chosen = docs.where(usable & keep).select("lang", F.pmod(order, F.lit(parts)).alias("h"), F.col("text").cast("string").alias("text")).where(F.col("text").isNotNull())

    def features(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in sliced(batches, "text", 8 << 20):
            grams, pad = gram_indices(*text_offsets(b.column(2)))
            ix, vs = [], []
            for s, e in zip(pad[:-1].tolist(), pad[1:].tolist(), strict=True):
                c = np.bincount(np.concatenate([g[s:e] for g in grams]), minlength=DIMS + 1)[:DIMS]
                i = np.flatnonzero(c)
                ix.append(i.astype(np.int32))
                vs.append((c[i] / max(1, c.sum())).astype(np.float32))
            yield pa.RecordBatch.from_arrays([b.column(0), b.column(1), pa.array(ix, pa.list_(pa.int32())), pa.array(vs, pa.list_(pa.float32()))], names=["lang", "h", "i", "v"])

    got = chosen.mapInArrow(features, "lang string, h long, i array<int>, v array<float>").toArrow()
    out: dict[str, list] = {}
    for lang, h, i, v in zip(*(got.column(c).to_pylist() for c in ("lang", "h")), got.column("i"), got.column("v"), strict=True):
        i = i.values.to_numpy().astype(np.int64)
        out.setdefault(lang, []).append((h, i.tobytes(), i, v.values.to_numpy().astype(np.float64)))
    return [(lang, i, v) for lang in sorted(out) for _, _, i, v in sorted(out[lang], key=lambda r: r[:2])[:per_language] if len(i)]


def identify(docs: DataFrame, per_language: int = 400, batch_bytes: int = 4 << 20) -> DataFrame:
    """doc_id, held_out, lang_pred, score for every row of docs(doc_id, text, lang)."""
    spark = docs.sparkSession
    model = train(training_rows(docs, per_language))
    shared = spark.sparkContext.broadcast(model)  # a few columns of DIMS floats, whatever the input

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        m = shared.value
        for b in sliced(batches, "text", batch_bytes):
            lang, score = m.predict(b.column(2)) if m else (["und"] * b.num_rows, np.zeros(b.num_rows))
            yield pa.RecordBatch.from_arrays([b.column(0), b.column(1), pa.array(lang, pa.string()), pa.array(score)], names=["doc_id", "held_out", "lang_pred", "score"])

    held = F.coalesce(id_remainder(F.col("doc_id")) == 2, F.lit(False))
    return docs.select(F.col("doc_id").cast("long").alias("doc_id"), held.alias("held_out"), F.col("text").cast("string").alias("text")).mapInArrow(run, "doc_id long, held_out boolean, lang_pred string, score double")


def keep_identified(docs: DataFrame, per_language: int = 400, min_score: float = 0.2, batch_bytes: int = 1 << 20) -> DataFrame:
    """The rows of docs, all columns, whose language was recognised: not `und`, and with a score of min_score or more.

    Only the text goes to the Python workers, and only the score comes back.
    """
    spark = docs.sparkSession
    model = train(training_rows(docs, per_language))
    shared = spark.sparkContext.broadcast(model)

    def scores(texts: pa.Array) -> pa.Array:
        m = shared.value
        out = [np.zeros(0)]
        for b in sliced([pa.RecordBatch.from_arrays([texts], names=["text"])], "text", batch_bytes):
            lang, score = m.predict(b.column(0)) if m else (["und"] * b.num_rows, np.zeros(b.num_rows))
            out.append(np.where(np.array(lang, dtype=object) == "und", -1.0, score))
        return pa.array(np.concatenate(out))

    return docs.where(F.arrow_udf(scores, "double")(F.col("text").cast("string")) >= min_score)
