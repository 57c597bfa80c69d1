"""A linear-chain conditional random field for token labels: training, both decoders, and two simpler baselines.

Training reports become rows of hashed token features (native expressions); texts to be tagged go to the workers as
they are, which make the same features for a batch at a time. Training sums gradients per partition with
broadcast weights and adds them up by index in Spark; a limited-memory quasi-Newton step runs on the driver over
features x labels numbers. Decoding is one narrow pass with the weights broadcast once. In the workers the tokens of
many reports are held in ragged arrays, and the recursions run over positions of all of them at once.

Defined results: texts that are null or have no token have no spans; repeated rows repeat theirs; an empty training
table gives a model that labels everything `O`; other columns are ignored.
"""

from __future__ import annotations

from collections.abc import Iterator
from dataclasses import dataclass, field

import numpy as np
import pyarrow as pa
import pyarrow.compute
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from deid_engine.functions import ragged
from deid_engine.functions.text import FeatureRegistry, tokens, union
from deid_engine.session import ship_package


def logsumexp(x: np.ndarray, axis: int) -> np.ndarray:
    top = x.max(axis=axis, keepdims=True)
    return (top + np.log(np.exp(x - top).sum(axis=axis, keepdims=True))).squeeze(axis)


def forward_backward(u: np.ndarray, start: np.ndarray, trans: np.ndarray) -> tuple[float, np.ndarray, np.ndarray]:
    """log Z, label marginals (n, L), summed edge marginals (L, L)."""
    n, labels = u.shape
    a, b = np.empty((n, labels)), np.zeros((n, labels))
    a[0] = start + u[0]
    for t in range(1, n):
        a[t] = u[t] + logsumexp(a[t - 1][:, None] + trans, axis=0)
    for t in range(n - 2, -1, -1):
        b[t] = logsumexp(trans + (u[t + 1] + b[t + 1])[None, :], axis=1)
    z = float(logsumexp(a[-1], axis=0))
    edges = np.zeros((labels, labels))
    for t in range(1, n):
        edges += np.exp(a[t - 1][:, None] + trans + (u[t] + b[t])[None, :] - z)
    return z, np.exp(a + b - z), edges


def viterbi(u: np.ndarray, start: np.ndarray, trans: np.ndarray) -> np.ndarray:
    """Best label sequence; ties go to the lowest label."""
    n, labels = u.shape
    best, back = start + u[0], np.zeros((n, labels), dtype=int)
    for t in range(1, n):
        s = best[:, None] + trans
        back[t] = s.argmax(axis=0)
        best = s.max(axis=0) + u[t]
    path = [int(best.argmax())]
    for t in range(n - 1, 0, -1):
        path.append(int(back[t, path[-1]]))
    return np.array(path[::-1])


def _blocks(off: np.ndarray, most: int = 40_000) -> Iterator[tuple[np.ndarray, np.ndarray, np.ndarray]]:
    """Sequences of like length together: their numbers, a mask (sequence, position), and the positions it marks."""
    size = np.diff(off)
    order = np.argsort(size, kind="stable")
    order = order[size[order] > 0]
    at = 0
    while at < len(order):
        width = size[order[at:]]
        many = max(1, int(np.searchsorted(width * np.arange(1, len(width) + 1), most, side="right")))
        part = order[at : at + many]
        mask = np.arange(size[part].max())[None, :] < size[part][:, None]
        yield part, mask, (off[:-1][part][:, None] + np.arange(mask.shape[1]))[mask]
        at += many


def forward_backward_all(u: np.ndarray, off: np.ndarray, start: np.ndarray, trans: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """log Z of each sequence, label marginals of all tokens, edge marginals summed over all sequences."""
    z, node, edges = np.zeros(len(off) - 1), np.zeros_like(u), np.zeros_like(trans)
    for part, mask, at in _blocks(off):
        n, width = mask.shape
        x = np.zeros((n, width, u.shape[1]))
        x[mask] = u[at]
        a, b = np.empty_like(x), np.zeros_like(x)
        a[:, 0] = start + x[:, 0]
        for k in range(1, width):
            a[:, k] = np.where(mask[:, k, None], x[:, k] + logsumexp(a[:, k - 1, :, None] + trans, axis=1), a[:, k - 1])
        zs = logsumexp(a[:, -1], axis=1)
        for k in range(width - 2, -1, -1):
            b[:, k] = np.where(mask[:, k + 1, None], logsumexp(trans + (x[:, k + 1] + b[:, k + 1])[:, None, :], axis=2), 0)
        for k in range(1, width):
            on = mask[:, k]
            edges += np.exp(a[on, k - 1, :, None] + trans + (x[on, k] + b[on, k])[:, None, :] - zs[on, None, None]).sum(axis=0)
        z[part], node[at] = zs, np.exp(a + b - zs[:, None, None])[mask]
    return z, node, edges


def posteriors_all(u: np.ndarray, off: np.ndarray, start: np.ndarray, trans: np.ndarray) -> np.ndarray:
    """Label marginals of all tokens, as forward_backward_all gives them, from probabilities scaled at every position.

    Weights too far apart for that (a share below the least number would vanish) go through logarithms.
    """
    if len(u) and np.ptp(u, axis=1).max() + 2 * np.ptp(trans) + np.ptp(start) > 300:
        return forward_backward_all(u, off, start, trans)[1]
    node, step, one = np.zeros_like(u), np.exp(trans - trans.max()), np.ones(u.shape[1])
    for part, mask, at in _blocks(off):
        n, width = mask.shape
        mask, place = mask.T, np.flatnonzero(mask.T)  # positions first: those of one step lie together
        at = (off[:-1][part][None, :] + np.arange(width)[:, None])[mask]
        x = np.ones((width, n, u.shape[1]))
        own = u[at]
        x.reshape(-1, u.shape[1])[place] = np.exp(own - own.max(axis=1, keepdims=True))
        a, b = np.empty_like(x), np.ones_like(x)
        a[0] = np.exp(start - start.max()) * x[0]
        a[0] /= (a[0] @ one)[:, None]
        for k in range(1, width):
            np.matmul(a[k - 1], step, out=a[k])
            a[k] *= x[k]
            a[k] /= (a[k] @ one)[:, None]
        for k in range(width - 2, -1, -1):
            back = (x[k + 1] * b[k + 1]) @ step.T
            back /= (back @ one)[:, None]
            if not mask[k + 1].all():
                back[~mask[k + 1]] = 1
            b[k] = back
        p = (a * b).reshape(-1, u.shape[1])[place]
        node[at] = p / (p @ one)[:, None]
    return node


def viterbi_all(u: np.ndarray, off: np.ndarray, start: np.ndarray, trans: np.ndarray) -> np.ndarray:
    """Best labels of all tokens; ties go to the lowest label."""
    out = np.zeros(len(u), dtype=np.int64)
    for _, mask, at in _blocks(off):
        n, width = mask.shape
        x = np.zeros((n, width, u.shape[1]))
        x[mask] = u[at]
        best, back = start + x[:, 0], np.zeros(x.shape, dtype=np.int32)
        same = np.arange(u.shape[1])
        for k in range(1, width):
            s = best[:, :, None] + trans
            on = mask[:, k, None]
            back[:, k] = np.where(on, s.argmax(axis=1), same)  # beyond its end a path stays where it is
            best = np.where(on, s.max(axis=1) + x[:, k], best)
        path = np.zeros((n, width), dtype=np.int64)
        path[:, -1] = best.argmax(axis=1)
        for k in range(width - 1, 0, -1):
            path[:, k - 1] = back[np.arange(n), k, path[:, k]]
        out[at] = path[mask]
    return out


@dataclass
class CrfModel:
    labels: list[str]  # label 0 is 'O'
    bits: int
    theta: np.ndarray  # features x L, then start L, then transitions L x L
    log: list[float] = field(default_factory=list)

    def parts(self) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
        n = len(self.labels)
        f = (1 << self.bits) * n
        return self.theta[:f].reshape(-1, n), self.theta[f : f + n], self.theta[f + n :].reshape(n, n)


def _tokens(col: pa.Array, kind: type = np.int64) -> tuple[np.ndarray, np.ndarray]:
    """Offsets of the rows' tokens, and a table of features (or of label weights), one row a token."""
    off = col.offsets.to_numpy().astype(np.int64)
    inner = col.flatten()
    flat = inner.flatten().to_numpy(zero_copy_only=False).astype(kind)
    return off - off[0], flat.reshape(len(inner), -1) if len(inner) else flat.reshape(0, 1)


def emission(weights: np.ndarray, feats: np.ndarray) -> np.ndarray:
    """Sums of the weights of each token's features."""
    out = weights[feats[:, 0]].copy()
    for k in range(1, feats.shape[1]):
        out += weights[feats[:, k]]
    return out


def sequences(docs: DataFrame, key: str, registry: FeatureRegistry, bits: int = 14, gold: DataFrame | None = None, labels: list[str] | None = None) -> DataFrame:
    """(key, text, toks, feats[, y]): one row per report; y from gold spans that hold the token."""
    known = [F.col("known")] if registry.linked else []
    base = docs.select(key, "text", *known, tokens(F.col("text")).alias("toks"))
    base = base.withColumn("feats", registry.hashed(F.col("toks"), bits, *known)).where(F.size("toks") > 0).drop("known")
    if gold is None:
        return base
    spans = gold.groupBy(key).agg(F.collect_list(F.struct("start", "stop", "label")).alias("g"))
    none = F.array().cast("array<struct<start:int,stop:int,label:string>>")
    joined = base.join(spans, key, "left").withColumn("g", F.coalesce("g", none))
    inside = F.transform("toks", lambda t: F.coalesce(F.get(F.filter("g", lambda s: (s["start"] <= t["start"]) & (t["stop"] <= s["stop"])), 0)["label"], F.lit("O")))
    number = F.transform(inside, lambda x: F.greatest(F.array_position(F.lit(labels), x).cast("int") - 1, F.lit(0)))
    return joined.select(key, "text", "toks", "feats", number.alias("y"))


def fit(seqs: DataFrame, labels: list[str], bits: int = 14, l2: float = 0.05, most_rounds: int = 25, transitions: bool = True) -> CrfModel:
    """Maximise the penalised log-likelihood. transitions=False gives the independent-token baseline."""
    spark = seqs.sparkSession
    ship_package(spark)
    n = len(labels)
    size = (1 << bits) * n + n + n * n
    data = seqs.select("feats", "y").cache()

    def value_and_gradient(theta: np.ndarray) -> tuple[float, np.ndarray]:
        shared = spark.sparkContext.broadcast(theta)

        def part(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
            w, s, t = CrfModel(labels, bits, shared.value).parts()
            g, like = np.zeros(size), 0.0
            base = (1 << bits) * n
            for b in batches:
                off, feats = _tokens(b.column(0))
                if not len(feats):
                    continue
                y = b.column(1).flatten().to_numpy().astype(np.int64)
                u = emission(w, feats)
                z, node, edge = forward_backward_all(u, off, s, t)
                first = off[:-1][np.diff(off) > 0]
                inner = np.ones(len(y), dtype=bool)
                inner[first] = False
                inner = np.flatnonzero(inner)
                like += u[np.arange(len(y)), y].sum() + s[y[first]].sum() + t[y[inner - 1], y[inner]].sum() - z.sum()
                d = -node
                d[np.arange(len(y)), y] += 1
                per = g[:base].reshape(-1, n)
                for k in range(n):
                    per[:, k] += np.bincount(feats.ravel(), weights=np.repeat(d[:, k], feats.shape[1]), minlength=1 << bits)
                g[base : base + n] += d[first].sum(axis=0)
                e = np.bincount(y[inner - 1] * n + y[inner], minlength=n * n).reshape(n, n) - edge
                g[base + n :] += e.reshape(-1)
            at = np.flatnonzero(g)
            yield pa.RecordBatch.from_arrays([pa.array(np.append(at, -1)), pa.array(np.append(g[at], like))], names=["i", "v"])

        rows = data.mapInArrow(part, "i long, v double").groupBy("i").agg(F.sum("v").alias("v")).toPandas()
        shared.unpersist()
        grad = np.zeros(size)
        there = rows["i"] >= 0
        grad[rows["i"][there]] = rows["v"][there]
        if not transitions:
            grad[-n * n - n :] = 0
        like = float(rows["v"][~there].sum())
        return -like + l2 / 2 * float(theta @ theta), -grad + l2 * theta

    model = CrfModel(labels, bits, np.zeros(size))
    model.theta, model.log = _lbfgs(value_and_gradient, model.theta, most_rounds)
    data.unpersist()
    return model


def _lbfgs(fn, x: np.ndarray, most: int, memory: int = 6, tol: float = 1e-4) -> tuple[np.ndarray, list[float]]:
    f, g = fn(x)
    s_list, y_list, log = [], [], [f]
    for _ in range(most):
        q, alphas = g.copy(), []
        for s, y in zip(reversed(s_list), reversed(y_list), strict=True):
            a = (s @ q) / (y @ s)
            alphas.append(a)
            q -= a * y
        q *= (s_list[-1] @ y_list[-1]) / (y_list[-1] @ y_list[-1]) if s_list else 1 / max(1.0, float(np.linalg.norm(g)))
        for s, y, a in zip(s_list, y_list, reversed(alphas), strict=True):
            q += (a - (y @ q) / (y @ s)) * s
        step, slope = 1.0, -float(g @ q)
        while True:
            nx = x - step * q
            nf, ng = fn(nx)
            if nf <= f + 1e-4 * step * slope or step < 1e-6:
                break
            step /= 2
        s, y = nx - x, ng - g
        if s @ y > 1e-10:
            s_list, y_list = [*s_list, s][-memory:], [*y_list, y][-memory:]
        done = abs(f - nf) <= tol * max(1.0, abs(f))
        x, f, g = nx, nf, ng
        log.append(f)
        if done:
            break
    return x, log


def span_runs(off: np.ndarray, start: np.ndarray, stop: np.ndarray, y: np.ndarray, conf: np.ndarray, ends: tuple[np.ndarray, np.ndarray] | None = None) -> tuple[np.ndarray, ...]:
    """Runs of one named label over tokens of one row at most two characters apart: row, start, stop, label, least
    confidence, and where they begin and end by `ends`, another pair of offsets (else by start and stop)."""
    first, last_ = ends if ends is not None else (start, stop)
    named = np.flatnonzero(y > 0)
    row = np.repeat(np.arange(len(off) - 1), np.diff(off))[named]
    at, end, label = start[named], stop[named], y[named]
    joins = np.zeros(len(named), dtype=bool)
    joins[1:] = (named[1:] == named[:-1] + 1) & (label[1:] == label[:-1]) & (row[1:] == row[:-1]) & (at[1:] - end[:-1] <= 2)
    head = np.flatnonzero(~joins)
    if not len(head):
        none = np.zeros(0, np.int64)
        return none, none, none, none, np.zeros(0), none, none
    tail = np.append(head[1:], len(named)) - 1
    return row[head], at[head], end[tail], label[head], np.minimum.reduceat(conf[named], head), first[named[head]], last_[named[tail]]


def tag(docs: DataFrame, key: str, model: CrfModel, registry: FeatureRegistry, decode: str = "posterior", threshold: float | None = None) -> DataFrame:
    """(key, start, stop, label, value, confidence). threshold: take the best named label already at this posterior."""
    return tag_each(docs, key, {"": (model, registry)}, decode, threshold).drop("model")


def tag_each(docs: DataFrame, key: str, models: dict[str, tuple[CrfModel, FeatureRegistry]], decode: str = "posterior", threshold: float | None = None) -> DataFrame:
    """(model, key, start, stop, label, value, confidence): the spans of several models, by name, in one pass.

    Features are made once for all of them: each model reads those that its own registry has switched on.
    """
    if decode not in ("posterior", "viterbi"):
        raise ValueError(f"unknown decoder {decode}")
    used = [(name, m, r) for name, (m, r) in models.items()]
    if len({(m.bits, r.linked) for _, m, r in used}) != 1:
        raise ValueError("models of one pass must have the same bits and linked features alike")
    every = union(r for _, _, r in used)
    spark = docs.sparkSession
    ship_package(spark)
    shared = spark.sparkContext.broadcast([(name, m, r.columns()) for name, m, r in used])

    names, bits = every.columns(), used[0][1].bits

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            toks = ragged.batch_tokens(b.column(1))
            if not len(toks.word):
                continue
            feats = ragged.HashedFeatures(toks, names, bits, _known(b.column(2)) if every.linked else None)
            for name, m, columns in shared.value:
                w, s, t = m.parts()
                weigh = feats.weigher(w, columns)
                for rows in _pieces(toks.off):
                    off = toks.off[rows.start : rows.stop + 1]
                    part = slice(off[0], off[-1])
                    if part.start == part.stop:
                        continue
                    u, off = weigh(part), off - off[0]
                    node = posteriors_all(u, off, s, t)
                    y = viterbi_all(u, off, s, t) if decode == "viterbi" else node.argmax(axis=1)
                    if threshold is not None and len(m.labels) > 1:
                        best = node[:, 1:].argmax(axis=1) + 1
                        y = np.where(node[np.arange(len(y)), best] >= threshold, best, y)
                    row, lo, hi, label, conf, first, last = span_runs(off, toks.start[part], toks.stop[part], y, node[np.arange(len(y)), y], (toks.first[part], toks.last[part]))
                    called = pa.DictionaryArray.from_arrays(pa.array(label.astype(np.int32)), pa.array(m.labels, pa.string())).cast(pa.string())
                    cols = [pa.array([name] * len(row), pa.string()), b.column(0).take(pa.array(row + rows.start)), pa.array(lo.astype(np.int32)), pa.array(hi.astype(np.int32)), called, ragged.cut_out(toks.data, first, last), pa.array(conf)]
                    yield pa.RecordBatch.from_arrays(cols, names=["model", key, "start", "stop", "label", "value", "confidence"])

    read = docs.select(F.col(key).cast("long").alias(key), "text", *(["known"] if every.linked else []))
    return read.mapInArrow(run, f"model string, {key} long, start int, stop int, label string, value string, confidence double")


def _known(col: pa.Array) -> tuple[np.ndarray, pa.Array, pa.Array]:
    """Row, label and value of each element of an array<struct<label, value>>."""
    of = pa.compute.list_parent_indices(col).to_numpy().astype(np.int64)
    pairs = pa.compute.list_flatten(col)
    return of, pa.compute.struct_field(pairs, "label"), pa.compute.struct_field(pairs, "value")


def _pieces(off: np.ndarray, most: int = 40_000) -> Iterator[slice]:
    """Ranges of rows that hold some `most` tokens."""
    at = 0
    while at < len(off) - 1:
        upto = max(at + 1, int(np.searchsorted(off, off[at] + most, side="right")) - 1)
        yield slice(at, upto)
        at = upto


DECODED = {"viterbi": "pos int, label int", "posterior": "pos int, label int, p double", "score": "score double, log_z double"}


def decode(seqs: DataFrame, key: str, start: np.ndarray, trans: np.ndarray, how: str) -> DataFrame:
    """Decoders over sequences whose label weights are given: seqs has the key and u, an array of label weights a token.

    viterbi: (key, pos, label) of the best path, ties to the lowest label; posterior: (key, pos, label, p) of every
    label; score: (key, score, log_z) of the labels in column y. Sequences that are null or empty give no rows.
    """
    if how not in DECODED:
        raise ValueError(f"unknown decoder {how}")
    ship_package(seqs.sparkSession)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            off, u = _tokens(b.column(1), float)
            if not len(u):
                continue
            size = np.diff(off)
            row, pos = np.repeat(np.arange(len(size)), size), np.arange(len(u)) - np.repeat(off[:-1], size)
            if how == "viterbi":
                cols = [row, pos.astype(np.int32), viterbi_all(u, off, start, trans).astype(np.int32)]
            elif how == "posterior":
                n = u.shape[1]
                node = forward_backward_all(u, off, start, trans)[1]
                cols = [np.repeat(row, n), np.repeat(pos, n).astype(np.int32), np.tile(np.arange(n, dtype=np.int32), len(u)), node.reshape(-1)]
            else:
                y = b.column(2).flatten().to_numpy().astype(np.int64)
                each = u[np.arange(len(y)), y] + np.where(pos == 0, start[y], 0)
                each[1:] += np.where(pos[1:] > 0, trans[y[:-1], y[1:]], 0)
                there = np.flatnonzero(size)
                cols = [there, np.add.reduceat(each, off[:-1][there]), forward_backward_all(u, off, start, trans)[0][there]]
            names = [key, *(c.split()[0] for c in DECODED[how].split(", "))]
            yield pa.RecordBatch.from_arrays([b.column(0).take(pa.array(cols[0])), *map(pa.array, cols[1:])], names=names)

    cols = [F.col(key).cast("long").alias(key), F.col("u").cast("array<array<double>>").alias("u"), *([F.col("y").cast("array<int>").alias("y")] if how == "score" else [])]
    return seqs.where(F.size("u") > 0).select(*cols).mapInArrow(run, f"{key} long, {DECODED[how]}")


def binary_svm_spans(train: DataFrame, docs: DataFrame, key: str, registry: FeatureRegistry, gold: DataFrame, bits: int = 12, rounds: int = 20) -> DataFrame:
    """Baseline: protected or not, token by token, by a linear support vector machine; label PROTECTED only."""
    from pyspark.ml.classification import LinearSVC
    from pyspark.ml.feature import HashingTF

    base = train.select(key, tokens(F.col("text")).alias("t")).withColumn("f", registry.strings(F.col("t")))
    each = base.select(key, F.posexplode(F.arrays_zip("t", "f")).alias("pos", "x")).select(key, "x.t.start", "x.t.stop", F.col("x.f").alias("words"))
    spans = gold.select(F.col(key).alias("_k"), F.col("start").alias("_s"), F.col("stop").alias("_e"))
    each = each.join(spans, (F.col("_k") == F.col(key)) & (F.col("_s") <= F.col("start")) & (F.col("stop") <= F.col("_e")), "left").withColumn("label", F.col("_k").isNotNull().cast("double"))
    tf = HashingTF(inputCol="words", outputCol="features", numFeatures=1 << bits, binary=True)
    model = LinearSVC(maxIter=rounds, regParam=0.001).fit(tf.transform(each))
    ship_package(docs.sparkSession)
    names = registry.columns()
    shared = docs.sparkSession.sparkContext.broadcast((model.coefficients.toArray(), model.intercept, model.getThreshold()))

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        weights, intercept, threshold = shared.value
        for b in batches:
            toks = ragged.batch_tokens(b.column(1))
            if not len(toks.word):
                continue
            on = _over(ragged.HashedFeatures(toks, names, bits, None, ragged.murmur3, np.uint32), weights, intercept, threshold)
            row = np.searchsorted(toks.off, on, side="right") - 1
            cols = [b.column(0).take(pa.array(row)), pa.array(toks.start[on].astype(np.int32)), pa.array(toks.stop[on].astype(np.int32)), pa.array(["PROTECTED"] * len(on), pa.string()), toks.words.take(pa.array(toks.word[on]))]
            yield pa.RecordBatch.from_arrays(cols, names=[key, "start", "stop", "label", "value"])

    read = docs.select(F.col(key).cast("long").alias(key), "text")
    return read.mapInArrow(run, f"{key} long, start int, stop int, label string, value string")


def _over(feats: ragged.HashedFeatures, weights: np.ndarray, intercept: float, threshold: float) -> np.ndarray:
    """Tokens whose features weigh more than the threshold; features of one number count once."""
    out = []
    for at in range(0, len(feats.tokens.word), 100_000):
        table = np.sort(feats.table(slice(at, at + 100_000)).astype(np.int32), axis=1)
        w = weights[table]
        w[:, 1:][table[:, 1:] == table[:, :-1]] = 0
        out.append(at + np.flatnonzero(w.sum(axis=1) + intercept > threshold))
    return np.concatenate(out)
