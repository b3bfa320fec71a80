"""Toxicity by a factorization machine over hashed terms.

A text's terms are its words and the first four and five letters of longer words,
each hashed and counted once.  The machine scores a text by a weight for each
term and an inner product of factors for each pair of terms, so that two terms
which are harmless alone can be toxic together, and the reverse.

It is fitted on a bounded, seeded sample of labelled rows (``per_class`` of each
label): a pass over the sample counts every hashed term by label, and the
``max_terms`` terms with the clearest association are kept.  A term that tells
nothing alone is kept as well if it does so with another one: among the
``pair_terms`` most frequent terms, the odds at which two of them meet are compared
between the labels, whatever each does alone.  The machine is trained on these.  The sample's labels are broadcast, never the texts.  All
texts are then scored whole.  Labels, language, source and id are no inputs.

Null and empty texts have no terms and get the machine's intercept; an id that is
labelled twice counts with its larger label; without labels of both kinds every
score is 0; repeated rows are scored each; an empty table gives an empty result;
other columns are ignored.
"""

from __future__ import annotations

import re
import zlib

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from spgraph.llm.common import Memo, trimmed
from spgraph.storage import materialize

BITS = 22
WORDS = re.compile(r"[^\W_]+")


def terms(run: str) -> tuple[int, ...]:
    """Hashed terms of a run of non-space."""
    found = []
    for word in WORDS.findall(run.lower()):
        found.append(zlib.crc32(word.encode()) >> (32 - BITS))
        for n in (4, 5):
            if len(word) > n:
                found.append(zlib.crc32(f"{word[:n]}*".encode()) >> (32 - BITS))
    return tuple(found)


class Machine:
    """Second-order factorization machine with binary inputs; trained by AdaGrad on the logistic loss."""

    def __init__(self, features: np.ndarray, factors: int = 8, seed: int = 7):
        self.features = np.asarray(features, np.int64)  # the hashed terms, in the order of the weights
        rng = np.random.default_rng(seed)
        self.bias, self.w, self.v = 0.0, np.zeros(len(self.features)), rng.normal(0, 0.05, (len(self.features), factors))

    def raw(self, rows: list[np.ndarray]) -> np.ndarray:
        """Scores before the logistic function; a row holds positions in ``features``."""
        out = np.full(len(rows), self.bias)
        full = [k for k, r in enumerate(rows) if len(r)]
        if full:
            flat = np.concatenate([rows[k] for k in full])
            starts = np.r_[0, np.cumsum([len(rows[k]) for k in full])[:-1]]
            v = self.v[flat]
            sums, squares = np.add.reduceat(v, starts), np.add.reduceat(v * v, starts)
            out[full] += np.add.reduceat(self.w[flat], starts) + 0.5 * (sums * sums - squares).sum(axis=1)
        return out

    def fit(self, rows: list[np.ndarray], labels: np.ndarray, epochs: int = 30, batch: int = 256, rate: float = 0.1, decay: float = 1e-4, seed: int = 7) -> Machine:
        rng, labels = np.random.default_rng(seed), np.asarray(labels, float)
        share = labels.mean()
        self.bias = float(np.log(share / (1 - share)))
        gw, gv, gb = np.full_like(self.w, 1e-6), np.full_like(self.v, 1e-6), 1e-6
        for _ in range(epochs):
            order = rng.permutation(len(rows))
            for at in range(0, len(order), batch):
                part = order[at : at + batch]
                own = [rows[k] for k in part]
                error = 1 / (1 + np.exp(-np.clip(self.raw(own), -30, 30))) - labels[part]
                size = np.array([len(r) for r in own])
                d = error.mean()
                gb += d * d
                self.bias -= rate * d / np.sqrt(gb)
                if not size.sum():
                    continue
                flat, by = np.concatenate(own), np.repeat(np.arange(len(own)), size)
                v, scale = self.v[flat], error[by] / len(part)
                sums = np.zeros((len(own), self.v.shape[1]))
                np.add.at(sums, by, v)
                dw, dv = np.zeros_like(self.w), np.zeros_like(self.v)
                np.add.at(dw, flat, scale)
                np.add.at(dv, flat, scale[:, None] * (sums[by] - v))
                hit = np.unique(flat)
                dw[hit] += decay * self.w[hit]
                dv[hit] += decay * self.v[hit]
                gw[hit] += dw[hit] ** 2
                gv[hit] += dv[hit] ** 2
                self.w[hit] -= rate * dw[hit] / np.sqrt(gw[hit])
                self.v[hit] -= rate * dv[hit] / np.sqrt(gv[hit])
        return self

    def shift(self, sampled: float, true: float) -> None:
        """Correct the intercept for a sample in which label 1 is as common as ``sampled``, not ``true``."""
        self.bias += float(np.log(true / (1 - true)) - np.log(sampled / (1 - sampled)))


class Extractor:
    """The kept terms of texts, as positions; remembers runs of non-space."""

    def __init__(self, features: np.ndarray):
        place = {int(f): k for k, f in enumerate(features)}
        self.runs = Memo(lambda run: tuple(place[t] for t in terms(run) if t in place))

    def __call__(self, text: str | None) -> np.ndarray:
        if not text:
            return np.zeros(0, np.int64)
        found = set(map(self.runs.__getitem__, set(text.split())))
        return np.array(sorted({k for hits in found for k in hits}), np.int64)


def sample(labels: DataFrame, per_class: int, id_col: str = "doc_id", label_col: str = "toxic") -> tuple[DataFrame, dict[int, int]]:
    """At most ``per_class`` ids of each label in a seeded order, and how many there are of each."""
    clean = labels.where(F.col(id_col).isNotNull() & F.col(label_col).isin(0, 1)).groupBy(F.col(id_col).alias("doc_id")).agg(F.max(label_col).cast("int").alias("label"))
    clean = materialize(clean, "labels")
    counts = {r.label: r["count"] for r in clean.groupBy("label").count().collect()}
    chosen = [clean.where(F.col("label") == k).orderBy(F.xxhash64("doc_id", F.lit(11)), "doc_id").limit(per_class) for k in (0, 1)]
    return materialize(chosen[0].unionByName(chosen[1]), "sample"), counts


def interacting(rows: list[np.ndarray], labels: np.ndarray, many: int, least: float = 5.5) -> list[int]:
    """Of ``many`` terms those in a pair whose meeting depends on the label, the clearest pairs first.

    Two terms meet at some odds ratio in the rows of either label; pairs are taken
    whose log ratios lie over ``least`` standard errors apart (by chance
    one pair in 26 million).  Equal rows count once.
    """
    once = sorted({(int(y), tuple(r.tolist())) for r, y in zip(rows, labels, strict=True)})
    ratios, variance = [], 0.0
    for k in (0, 1):
        own = [r for y, r in once if y == k]
        x = np.zeros((len(own), many), np.float32)
        x[np.repeat(np.arange(len(own)), [len(r) for r in own]), np.array([t for r in own for t in r], np.int64)] = 1
        both = (x.T @ x).astype(np.float64)
        alone = both.diagonal().copy()
        cells = both, alone[:, None] - both, alone[None] - both, len(own) - alone[:, None] - alone[None] + both
        a, b, c, d = (x + 0.5 for x in cells)
        ratios.append(np.log(a * d / (b * c)))
        variance = variance + 1 / a + 1 / b + 1 / c + 1 / d
    z = np.triu(np.abs(ratios[1] - ratios[0]) / np.sqrt(variance), 1)
    i, j = np.nonzero(z > least)
    order = np.argsort(-z[i, j], kind="stable")
    return list(dict.fromkeys(np.stack([i[order], j[order]], axis=1).ravel().tolist()))


def fit(docs: DataFrame, labels: DataFrame, per_class: int = 6000, max_terms: int = 4096, pair_terms: int = 1024, id_col: str = "doc_id", text_col: str = "text", label_col: str = "toxic") -> Machine | None:
    """A machine for ``label_col`` of ``labels``, None without both labels; ``labels`` is already without held-out rows."""
    ids, counts = sample(labels, per_class, id_col, label_col)
    if not counts.get(0) or not counts.get(1):
        return None
    texts = docs.select(F.col(id_col).alias("doc_id"), F.col(text_col).alias("text")).join(F.broadcast(ids), "doc_id")  # at most 2 x per_class rows

    def hashed(batches):
        for batch in batches:
            found = [sorted({t for run in set((x or "").split()) for t in terms(run)}) for x in batch.column(1).to_pylist()]
            yield pa.RecordBatch.from_arrays([batch.column(0), pa.array(found, pa.list_(pa.int32()))], names=["label", "terms"])

    rows = materialize(texts.select("label", "text").mapInArrow(trimmed(hashed), "label int, terms array<int>"), "terms")
    n = {r.label: r["count"] for r in rows.groupBy("label").count().collect()}
    if not n.get(0) or not n.get(1):
        return None
    seen = rows.select("label", F.explode("terms").alias("term")).groupBy("term").agg(*[(F.sum((F.col("label") == k).cast("double")) + 0.5).alias(f"n{k}") for k in (0, 1)])
    odds = F.log(F.col("n1") / (n[1] + 1 - F.col("n1"))) - F.log(F.col("n0") / (n[0] + 1 - F.col("n0")))
    z = F.abs(odds) / F.sqrt(1 / F.col("n1") + 1 / F.col("n0"))
    best = seen.withColumn("odds", odds).withColumn("z", z).where("z >= 3.2 and abs(odds) >= 1").orderBy(F.desc("z"), "term").limit(max_terms)
    clear = [r.term for r in best.select("term").collect()]  # at most max_terms
    often = [r.term for r in seen.where("n0 + n1 > 20").orderBy(F.desc(F.col("n0") + F.col("n1")), "term").limit(pair_terms).select("term").collect()]  # at most pair_terms
    at = np.array(sorted({*clear, *often}), np.int64)
    keep = F.array(*[F.lit(int(f)) for f in at]) if len(at) else F.array()
    small = rows.select("label", F.array_intersect("terms", keep.cast("array<int>")).alias("terms")).toPandas()  # at most 2 x per_class rows of kept terms
    found = [np.sort(np.asarray(t, np.int64)) for t in small["terms"]]
    y = small["label"].to_numpy()
    common = np.array(sorted(often), np.int64)
    pairs = interacting([np.searchsorted(common, t[np.isin(t, common)]) for t in found], y, common.size)
    features = np.array(sorted(list(dict.fromkeys([*clear, *common[pairs].tolist()]))[:max_terms]), np.int64)
    x = [np.searchsorted(features, t[np.isin(t, features)]) for t in found]
    machine = Machine(features)
    order = np.lexsort(([hash(tuple(r.tolist())) for r in x], y))  # the order of rows must not depend on the cluster
    machine.fit([x[k] for k in order], y[order])
    machine.shift(n[1] / (n[0] + n[1]), counts[1] / (counts[0] + counts[1]))
    return machine


def score(docs: DataFrame, machine: Machine | None, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """``docs`` with ``score``, the chance of label 1."""
    if machine is None:
        return docs.withColumn("score", F.lit(0.0))
    shared = docs.sparkSession.sparkContext.broadcast(machine)  # max_terms weights and factors
    columns = docs.columns
    where = columns.index(text_col)

    def run(batches):
        own = shared.value
        extract = Extractor(own.features)
        for batch in batches:
            raw = own.raw([extract(x) for x in batch.column(where).to_pylist()])
            yield pa.RecordBatch.from_arrays([*batch.columns, pa.array(1 / (1 + np.exp(-np.clip(raw, -30, 30))))], names=[*columns, "score"])

    kinds = ", ".join(f"`{f.name}` {f.dataType.simpleString()}" for f in docs.schema)
    return docs.mapInArrow(trimmed(run), f"{kinds}, score double")


def held_out(id_col: str = "doc_id"):
    """Whether a row's label may not be learnt from: crc32 of the id as text, modulo 5, is 0."""
    return F.coalesce(F.crc32(F.col(id_col).cast("string")) % 5 == 0, F.lit(False))


def drop_toxic(docs: DataFrame, labels: DataFrame, limit: float = 0.5) -> DataFrame:
    """The rows of ``docs`` that a machine, fitted on them and the labels that are not held out, scores below ``limit``."""
    machine = fit(docs, labels.where(~held_out()))
    named = docs.select(F.struct(*docs.columns).alias("_row"), F.col("text"))
    return score(named, machine).where(F.col("score") < limit).select("_row.*")
