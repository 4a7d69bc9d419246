"""Toxicity by a convolutional text classifier: hashed word embeddings, filters of several widths, the maximum
of each over the whole text, and a logistic output; trained with numpy, thresholds calibrated by language."""

from __future__ import annotations

import pickle

import numpy as np
import pyarrow as pa
from pyspark import StorageLevel
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T

from ..operators.blocks import small_side
from .common import lean, small_batches
from .hashing import HashedWords

#: Labelled rows that are fitted in one place; more are dealt to tasks, and all of them are learned from.
MAX_TRAIN = 4000
MAX_PARTS = 24  # models that the driver averages at once, of 3 MB each; longer parts are streamed
MAX_KINDS = 64  # different labels or grades; more are refused


class ConvNet:
    """Word embeddings (sum of three slots), ``per_width`` filters of each width, ReLU, maximum over places."""

    def __init__(self, slots: int = 1 << 15, dim: int = 12, widths=(1, 2, 3), per_width: int = 8, seed: int = 3):
        r = np.random.Generator(np.random.PCG64(seed))
        self.slots, self.widths, self.per = slots, widths, per_width
        self.emb = r.normal(0, 0.1, (slots, dim)).astype(np.float32)
        self.filters = [r.normal(0, (w * dim) ** -0.5, (w, dim, per_width)).astype(np.float32) for w in widths]
        self.shift = [np.zeros(per_width, np.float32) for _ in widths]
        self.out, self.bias = r.normal(0, 0.3, len(widths) * per_width).astype(np.float32), np.float32(0)
        self.thresholds: dict[str, float] = {}

    def _places(self, slots: np.ndarray) -> np.ndarray:
        """(words + 2 * pad, dim): embedded words between zero rows, so that every width has a place."""
        pad = max(self.widths) - 1
        e = np.zeros((len(slots) + 2 * pad + 1, self.emb.shape[1]), np.float32)
        if len(slots):
            e[pad : pad + len(slots)] = self.emb[slots].sum(axis=1)
        return e

    def pooled(self, slots: np.ndarray, block: int = 4096) -> tuple[np.ndarray, list[np.ndarray]]:
        """Filter maxima of one text (at least 0), and the place of each; texts of any size, block by block."""
        pad, n = max(self.widths) - 1, max(1, len(slots))
        best = [np.full(self.per, -1e9, np.float32) for _ in self.widths]
        where = [np.zeros(self.per, np.int64) for _ in self.widths]
        for s in range(0, n, block):
            lo, hi = max(0, s - pad), min(n, s + block)
            e = self._places(slots[lo:hi])
            for k, w in enumerate(self.widths):
                m = len(e) - w + 1
                z = e[:m] @ self.filters[k][0]
                for j in range(1, w):
                    z += e[j : j + m] @ self.filters[k][j]
                top = z.argmax(axis=0)
                v = z[top, np.arange(self.per)] + self.shift[k]
                more = v > best[k]
                best[k], where[k] = np.where(more, v, best[k]), np.where(more, top + lo - pad, where[k])
        return np.maximum(np.concatenate(best), 0), where

    def logit(self, slots: np.ndarray) -> float:
        return float(self.pooled(slots)[0] @ self.out + self.bias)

    def fit(self, texts: list[np.ndarray], labels: np.ndarray, epochs: int = 8, batch: int = 32, rate: float = 0.05, seed: int = 5, share: float | None = None, past: list | None = None) -> None:
        """Adagrad on the logistic loss, rare labels weighted up; gradients run through the places of the maxima.
        ``share`` is that of label 1 where the rows are a part of more; ``past``, kept up to date, holds the sums of
        squares of steps before these."""
        r = np.random.Generator(np.random.PCG64(seed))
        share = float(np.clip(labels.mean() if share is None else share, 0.02, 0.98))
        weight = np.where(labels > 0, 0.5 / share, 0.5 / (1 - share))
        params = [self.emb, *self.filters, *self.shift, self.out]
        g2 = past[0] if past else self.no_steps()[0]
        gb = past[1] if past else 1e-6
        nw = len(self.widths)
        for epoch in range(epochs):
            step = rate / (1 + 0.3 * epoch)
            for idx in np.array_split(r.permutation(len(texts)), max(1, len(texts) // batch)):
                rows, vals = [], []
                d_f = [np.zeros_like(f) for f in self.filters]
                d_s = [np.zeros_like(s) for s in self.shift]
                d_out, d_bias = np.zeros_like(self.out), 0.0
                for i in idx.tolist():
                    slots = texts[i]
                    p, where = self.pooled(slots)
                    err = (1 / (1 + np.exp(-(p @ self.out + self.bias))) - labels[i]) * weight[i] / len(idx)
                    d_out += err * p
                    d_bias += err
                    for k, w in enumerate(self.widths):
                        on = p[k * self.per : (k + 1) * self.per] > 0
                        d = np.where(on, err * self.out[k * self.per : (k + 1) * self.per], 0).astype(np.float32)
                        d_s[k] += d
                        for j in range(w):
                            at = where[k] + j
                            ok = on & (at >= 0) & (at < len(slots))
                            if ok.any():
                                sl = slots[at[ok]]  # (filters, 3)
                                e = self.emb[sl].sum(axis=1)
                                d_f[k][j][:, ok] += (e * d[ok, None]).T
                                g = self.filters[k][j][:, ok].T * d[ok, None]
                                rows.append(sl.ravel())
                                vals.append(np.repeat(g, 3, axis=0))
                if rows:
                    u, inv = np.unique(np.concatenate(rows), return_inverse=True)
                    g = np.zeros((len(u), self.emb.shape[1]), np.float32)
                    np.add.at(g, inv, np.concatenate(vals))
                    g2[0][u] += g * g
                    self.emb[u] -= step * g / np.sqrt(g2[0][u])
                for p_, g, acc in zip([*self.filters, *self.shift, self.out], [*d_f, *d_s, d_out], g2[1:], strict=True):
                    acc += g * g
                    p_ -= step * g / np.sqrt(acc)
                gb += d_bias**2
                self.bias -= np.float32(step * d_bias / gb**0.5)
        if past:
            past[1] = gb
        assert nw == len(self.filters)

    def no_steps(self) -> list:
        return [[np.full(p.shape, 1e-6, np.float32) for p in (self.emb, *self.filters, *self.shift, self.out)], 1e-6]

    def calibrate(self, logits: np.ndarray, labels: np.ndarray, langs: list[str | None], least: int = 40) -> None:
        """Shifts the output so that 0.5 is the best cut of all labelled rows, and sets a threshold for each
        language with at least ``least`` rows of both kinds together; other languages use 0.5."""
        cut = best_cut(logits, labels)
        self.bias -= np.float32(cut)
        z = logits - cut
        known = np.array([g or "" for g in langs])
        for g in np.unique(known):
            own = known == g
            if own.sum() >= least and 0 < labels[own].sum() < own.sum():
                self.thresholds[str(g)] = float(1 / (1 + np.exp(-best_cut(z[own], labels[own]))))


def best_cut(logits: np.ndarray, labels: np.ndarray) -> float:
    """The middle of the gap below which errors, weighted alike for both labels, are least; 0 if one label is missing."""
    pos, neg = labels > 0, labels <= 0
    if not pos.any() or not neg.any():
        return 0.0
    order = np.argsort(logits, kind="stable")
    z, y = logits[order], pos[order]
    missed = np.concatenate([[0], np.cumsum(y)]) / pos.sum()
    wrong = 1 - np.concatenate([[0], np.cumsum(~y)]) / neg.sum()
    cost = missed + wrong
    cost[1:-1][z[1:] == z[:-1]] = np.inf
    at = np.flatnonzero(cost == cost.min())
    k = int(at[len(at) // 2])
    return float(z[0] - 1 if k == 0 else z[-1] + 1 if k == len(z) else (z[k - 1] + z[k]) / 2)


def hashed_sample(docs: DataFrame, labels: DataFrame, label_col: str, bound: int, slots: int, id_col: str = "doc_id", text_col: str = "text", kinds: int = 2) -> list[tuple[np.ndarray, float, str | None]]:
    """At most ``bound`` labelled texts as hashed words with label and language: the first by a hash of the id,
    half of the bound for rare labels first. Only ids and labels are ordered; the texts wanted are fetched after."""
    spark = docs.sparkSession
    known = labels.where(F.col(label_col).isNotNull()).groupBy(F.col(id_col).cast("long").alias("doc_id")).agg(F.max(label_col).cast("double").alias("label"))
    each = max(1, bound // kinds)
    chosen = None
    values = sorted(tuple(r) for r in known.select("label").distinct().limit(MAX_KINDS + 1).collect())
    if len(values) > MAX_KINDS:
        raise ValueError(f"{label_col} has more than {MAX_KINDS} different values")
    for (value,) in values:
        part = known.where(F.col("label") == value).orderBy(F.xxhash64("doc_id"), "doc_id").limit(each)
        chosen = part if chosen is None else chosen.union(part)
    if chosen is None:
        return []
    picked = [tuple(r) for r in chosen.collect()]  # bounded
    sent = spark.createDataFrame(picked, "doc_id long, label double")
    lang = F.col("lang") if "lang" in docs.columns else F.lit(None).cast("string")
    rows = docs.select(F.col(id_col).cast("long").alias("doc_id"), F.col(text_col).alias("text"), lang.alias("lang")).join(F.broadcast(sent), "doc_id")

    def hashed(batches):
        words = HashedWords(slots)
        for b in batches:
            yield pa.RecordBatch.from_arrays([b.column(0), pa.array([words.of(t).tobytes() for t in b.column(1).to_pylist()], pa.binary()), b.column(2), b.column(3)], ["doc_id", "slots", "lang", "label"])

    got = rows.mapInArrow(lean(hashed), "doc_id long, slots binary, lang string, label double").toArrow()
    out = sorted(zip(got["doc_id"].to_pylist(), got["slots"].to_pylist(), got["label"].to_pylist(), got["lang"].to_pylist(), strict=True), key=lambda r: (r[0], r[1]))[: 2 * bound]
    return [(np.frombuffer(s, np.int32).reshape(-1, 3), y, g) for _, s, y, g in out]


def train(docs: DataFrame, labels: DataFrame, label_col: str = "toxic", bound: int = MAX_TRAIN, seed: int = 3) -> ConvNet:
    """A classifier learned from all labelled rows: fitted on four fifths, calibrated on the fifth that it did not fit.
    Up to ``bound`` rows are fitted in one place, more in parts that are averaged after each round.

    Null labels are left out; without two kinds of labels nothing can be learned and every text scores 0.01.
    """
    small_batches(docs.sparkSession)
    net = ConvNet(seed=seed)
    known = labels.where(F.col(label_col).isNotNull()).groupBy(F.col("doc_id").cast("long").alias("doc_id")).agg(F.max(label_col).cast("double").alias("label"))
    lang = F.col("lang") if "lang" in docs.columns else F.lit(None).cast("string")
    rows = docs.select(F.col("doc_id").cast("long").alias("doc_id"), "text", lang.alias("lang")).join(small_side(known), "doc_id")
    kinds = {r["label"] > 0: r["n"] for r in rows.groupBy((F.col("label") > 0).cast("double").alias("label")).agg(F.count("*").alias("n")).collect()}
    n = sum(kinds.values())
    if len(kinds) < 2:
        net.out[:], net.bias = 0, np.float32(np.log(0.01 / 0.99))
        return net
    if n <= bound:
        return _fit_here(net, rows)
    return _fit_in_parts(net, rows, kinds[True] / n, -(-n // bound))


def _fit_here(net: ConvNet, labelled: DataFrame) -> ConvNet:
    def hashed(batches):
        words = HashedWords(net.slots)
        for b in batches:
            yield pa.RecordBatch.from_arrays([b.column(0), pa.array([words.of(t).tobytes() for t in b.column(1).to_pylist()], pa.binary()), b.column(2), b.column(3)], ["doc_id", "slots", "lang", "label"])

    got = labelled.select("doc_id", "text", "lang", "label").mapInArrow(lean(hashed), "doc_id long, slots binary, lang string, label double").toArrow()
    rows = sorted(zip(got["doc_id"].to_pylist(), got["slots"].to_pylist(), got["label"].to_pylist(), got["lang"].to_pylist(), strict=True), key=lambda r: (r[0], r[1]))
    texts, y = [np.frombuffer(r[1], np.int32).reshape(-1, 3) for r in rows], np.array([r[2] for r in rows], np.float32)
    own = np.arange(len(rows)) % 5 == 0
    fit = np.flatnonzero(~own) if len(rows) >= 50 else np.arange(len(rows))
    net.fit([texts[i] for i in fit], y[fit])
    held = np.flatnonzero(own) if len(rows) >= 50 else fit
    if 0 < y[held].sum() < len(held):
        net.calibrate(np.array([net.logit(texts[i]) for i in held]), y[held], [rows[i][3] for i in held])
    return net


def _fit_in_parts(net: ConvNet, labelled: DataFrame, share: float, parts: int) -> ConvNet:
    """Rounds in which every task continues the model on its rows, one after another, and the results are averaged:
    words over the tasks that met them, all else over the rows. The more parts, the fewer rounds (two at least)."""
    rounds = max(2, round(8 / parts**0.5))
    own = F.pmod(F.xxhash64("doc_id", F.lit(5)), F.lit(5)) == 0
    dealt = labelled.repartition(min(parts, MAX_PARTS), "doc_id").sortWithinPartitions(F.xxhash64("doc_id"), "doc_id", "text").select("text", "lang", "label", own.alias("own")).persist(StorageLevel.DISK_ONLY)
    sc, past = labelled.sparkSession.sparkContext, net.no_steps()
    try:
        for turn in range(rounds):
            sent = sc.broadcast((net, past))

            def part(batches, sent=sent, turn=turn):
                net, past = pickle.loads(pickle.dumps(sent.value))
                words, met, n = HashedWords(net.slots), np.zeros(net.slots, bool), 0
                for b in batches:
                    texts = [words.of(t) for t in b.column(0).to_pylist()]
                    if not texts:
                        continue
                    for t in texts:
                        met[t.ravel()] = True
                    net.fit(texts, b.column(1).to_numpy(), epochs=1, rate=0.05 / (1 + 0.3 * turn), seed=turn, share=share, past=past)
                    n += len(texts)
                if n:
                    at = np.flatnonzero(met).astype(np.int32)
                    rest = [*net.filters, *net.shift, net.out, net.bias, *past[0][1:], past[1]]
                    yield pa.RecordBatch.from_arrays([pa.array([pickle.dumps((n, at, net.emb[at], past[0][0][at], rest))], pa.binary())], ["model"])

            got = [pickle.loads(m) for m in dealt.where(~F.col("own")).select("text", "label").coalesce(MAX_PARTS).mapInArrow(lean(part), "model binary").toArrow()["model"].to_pylist()]
            got.sort(key=lambda m: (m[0], m[1].tobytes(), m[2].tobytes()))
            total, met = sum(m[0] for m in got), np.zeros(net.slots, np.float32)
            emb, squares = np.zeros_like(net.emb, np.float64), np.zeros_like(net.emb, np.float64)
            for _, at, e, g, _ in got:
                met[at] += 1
                emb[at] += e
                squares[at] += g
            on = met > 0
            net.emb[on], past[0][0][on] = (emb[on] / met[on, None]).astype(np.float32), (squares[on] / met[on, None]).astype(np.float32)
            mean = [sum(np.asarray(m[4][i], np.float64) * (m[0] / total) for m in got) for i in range(len(got[0][4]))]
            w = len(net.widths)
            net.filters, net.shift = [x.astype(np.float32) for x in mean[:w]], [x.astype(np.float32) for x in mean[w : 2 * w]]
            net.out, net.bias = mean[2 * w].astype(np.float32), np.float32(mean[2 * w + 1])
            past = [[past[0][0], *[x.astype(np.float32) for x in mean[2 * w + 2 : -1]]], float(mean[-1])]
        sent = sc.broadcast(net)

        def judged(batches):
            words = HashedWords(sent.value.slots)
            for b in batches:
                z = np.array([round(sent.value.logit(words.of(t)), 3) for t in b.column(0).to_pylist()], float)
                yield pa.RecordBatch.from_arrays([b.column(1), b.column(2), pa.array(z)], ["lang", "label", "z"])

        cells = dealt.where("own").select("text", "lang", "label").mapInArrow(lean(judged), "lang string, label double, z double").groupBy("lang", "label", "z").count().toArrow()
    finally:
        dealt.unpersist()
    many = cells["count"].to_numpy()
    y, z = np.repeat(cells["label"].to_numpy(), many), np.repeat(cells["z"].to_numpy(), many)
    if 0 < (y > 0).sum() < len(y):
        net.calibrate(z, y, np.repeat(np.array([g or "" for g in cells["lang"].to_pylist()]), many).tolist())
    return net


def score(docs: DataFrame, net: ConvNet, text_col: str = "text") -> DataFrame:
    """``docs`` with score (0 to 1), predicted (score at least 0.5) and rejected (score at least its language's
    threshold) added; columns of these names are replaced. Null and empty texts have a score as well."""
    spark = docs.sparkSession
    small_batches(spark)
    sent = spark.sparkContext.broadcast(net)
    keep = [c for c in docs.columns if c not in ("score", "predicted", "rejected")]
    rows = docs.select(*keep)
    kind = T.StructType([*rows.schema.fields, T.StructField("score", T.DoubleType()), T.StructField("predicted", T.IntegerType()), T.StructField("rejected", T.BooleanType())])

    def of(batches):
        net = sent.value
        words = HashedWords(net.slots)
        for b in batches:
            text = b.schema.get_field_index(text_col)
            lang = b.schema.get_field_index("lang")
            z = np.array([net.logit(words.of(t)) for t in b.column(text).to_pylist()])
            p = 1 / (1 + np.exp(-np.clip(z, -40, 40)))
            limit = np.array([net.thresholds.get(g or "", 0.5) for g in b.column(lang).to_pylist()]) if lang >= 0 else np.full(len(z), 0.5)
            yield pa.RecordBatch.from_arrays([*b.columns, pa.array(p, pa.float64()), pa.array((p >= 0.5).astype(np.int32), pa.int32()), pa.array(p >= limit, pa.bool_())], [*b.schema.names, "score", "predicted", "rejected"])

    return rows.mapInArrow(lean(of), kind)
