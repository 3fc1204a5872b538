"""Toxicity by a factorization machine over hashed terms.

Terms are words and their leading bytes, hashed into buckets. The machine adds to
linear weights an inner product of factors for each pair of terms present, so a
pair such as an insult with a group mention can count for more (or less) than
its parts. Terms get weights for what they tell by themselves, and pairs of terms
that stand close together bring in both of theirs when the pair tells clearly
more than either, so that words that are harmless alone can interact. It is fitted
on the driver from a bounded sample of labelled rows; scoring is one pass over the
documents without a shuffle.
"""

from __future__ import annotations

from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql.types import ArrayType, BooleanType, DoubleType, IntegerType, LongType, StructField, StructType

from planreuse.llm import kernels as K
from planreuse.llm.store import dropping_shuffles, written

PREFIXES = (4, 5, 6)


def term_buckets(texts: pa.Array, buckets: int) -> tuple[np.ndarray, np.ndarray]:
    """Distinct (row, bucket) pairs of a batch, ordered by row: lower-cased words, and prefixes of longer ones."""
    w = K.find_words(texts, K.ALNUM_SEPARATORS)
    rows, codes = [w.doc_of()], [K.word_hashes(w, lower=True)]
    for k in PREFIXES:
        long = np.flatnonzero(w.ends - w.starts > k)
        cut = K.Words(w.data, w.doc_offsets, w.starts[long], w.starts[long] + k, w.first)
        rows.append(rows[0][long])
        codes.append(K.mix(K.word_hashes(cut, lower=True) + np.uint64(k)))
    both = np.unique((np.concatenate(rows).astype(np.uint64) * np.uint64(buckets)) + np.concatenate(codes) % np.uint64(buckets))
    return (both // np.uint64(buckets)).astype(np.int64), (both % np.uint64(buckets)).astype(np.int64)


def pair_codes(texts: pa.Array, buckets: int, reach: int) -> tuple[np.ndarray, np.ndarray]:
    """Distinct (row, pair) of a batch for words at most `reach` apart, whatever their order; a pair is its lesser bucket times buckets plus the other."""
    w = K.find_words(texts, K.ALNUM_SEPARATORS)
    t, row = K.word_hashes(w, lower=True) % np.uint64(buckets), w.doc_of().astype(np.uint64)
    size = np.uint64(buckets) ** np.uint64(2)
    out = [np.zeros(0, np.uint64)]
    for k in range(1, reach + 1):
        a, b = t[:-k], t[k:]
        on = (row[:-k] == row[k:]) & (a != b)
        out.append(row[:-k][on] * size + np.minimum(a[on], b[on]) * np.uint64(buckets) + np.maximum(a[on], b[on]))
    both = np.unique(np.concatenate(out))
    return (both // size).astype(np.int64), (both % size).astype(np.int64)


@dataclass
class FactorizationMachine:
    buckets: int
    used: np.ndarray  # buckets with weights, sorted
    bias: float
    linear: np.ndarray
    factors: np.ndarray  # one row per used bucket

    def score(self, rows: np.ndarray, buckets: np.ndarray, n: int) -> np.ndarray:
        """Probability of each of n rows from its distinct buckets."""
        on = K.in_sorted(buckets, self.used)
        r, j = rows[on], np.searchsorted(self.used, buckets[on])
        out = np.full(n, self.bias) + np.bincount(r, self.linear[j], n)
        for f in range(self.factors.shape[1]):
            v = self.factors[j, f]
            out += 0.5 * (np.bincount(r, v, n) ** 2 - np.bincount(r, v * v, n))
        return 1 / (1 + np.exp(-np.clip(out, -30, 30)))


def fit(x: np.ndarray, y: np.ndarray, used: np.ndarray, buckets: int, rank: int = 4, epochs: int = 40, rate: float = 0.2, ridge: float = 1e-4, seed: int = 7) -> FactorizationMachine:
    """AdaGrad on the logistic loss; x: rows by used buckets, 0/1."""
    rng = np.random.default_rng(seed)
    n, m = x.shape
    prior = np.log((y.sum() + 0.5) / (n - y.sum() + 0.5)) if n else 0.0
    b, w, v = float(prior), np.zeros(m), rng.normal(0, 0.01, (m, rank))
    gb, gw, gv = 1e-8, np.full(m, 1e-8), np.full((m, rank), 1e-8)
    for _ in range(epochs if m and n else 0):
        order = rng.permutation(n)
        for at in range(0, n, 256):
            i = order[at : at + 256]
            a = x[i].astype(np.float64)
            s = a @ v
            z = b + a @ w + 0.5 * (s * s - a @ (v * v)).sum(1)
            e = (1 / (1 + np.exp(-np.clip(z, -30, 30))) - y[i]) / len(i)
            db, dw = e.sum(), a.T @ e + ridge * w
            dv = a.T @ (e[:, None] * s) - v * (a.T @ e)[:, None] + ridge * v
            gb, gw, gv = gb + db * db, gw + dw * dw, gv + dv * dv
            b -= rate * db / np.sqrt(gb)
            w -= rate * dw / np.sqrt(gw)
            v -= 0.2 * rate * dv / np.sqrt(gv)
    return FactorizationMachine(buckets, used, b, w, v)


def held_out(id_col: str):
    """True for the fifth of ids whose labels are never learnt."""
    return F.crc32(F.col(id_col).cast("string").cast("binary")) % 5 == 0


def _z(pos, neg, n1: int, n0: int):
    """Class difference in standard errors, of numbers or arrays."""
    p = (pos + neg + 0.5) / (n1 + n0 + 1.0)
    return abs((pos + 0.5) / (n1 + 1.0) - (neg + 0.5) / (n0 + 1.0)) / (p * (1 - p) * (1 / n1 + 1 / n0)) ** 0.5


def _strong_pairs(sample: DataFrame, single: dict[int, float], n1: int, n0: int, buckets: int, reach: int, pairs: int) -> np.ndarray:
    """Buckets of the `pairs` pairs that tell most, of those that tell half as much again as either part and are in five rows of class 1 or more. single: what each bucket tells."""
    spark = sample.sparkSession

    def emit(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in K.slices(batches, "text", 1 << 18):
            yield pa.record_batch([pa.array(pair_codes(b.column(1), buckets, reach)[1])], names=["pair"])

    found = sample.where("y = 1").mapInArrow(emit, "pair long").groupBy("pair").count().where("count >= 5").toArrow()
    codes = np.sort(found["pair"].to_numpy())
    shared = spark.sparkContext.broadcast(codes)

    def count(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        own = shared.value
        n = np.zeros((2, len(own)), np.int64)
        for b in K.slices(batches, "text", 1 << 18):
            row, code = pair_codes(b.column(1), buckets, reach)
            on = K.in_sorted(code, own)
            np.add.at(n, ((b.column(0).to_numpy()[row[on]] == 1).astype(int), np.searchsorted(own, code[on])), 1)
        at = np.flatnonzero(n.sum(0))
        yield pa.record_batch([pa.array(own[at]), pa.array(n[1, at]), pa.array(n[0, at])], names=["pair", "pos", "neg"])

    if not len(codes):
        return codes
    t = sample.mapInArrow(count, "pair long, pos long, neg long").groupBy("pair").agg(F.sum("pos").alias("pos"), F.sum("neg").alias("neg")).toArrow()
    code, pos, neg = (t[c].to_numpy() for c in ("pair", "pos", "neg"))
    z = _z(pos, neg, n1, n0)
    parts = np.stack([code // buckets, code % buckets])
    alone = np.array([[single.get(int(x), 0.0) for x in p] for p in parts]).max(0)
    on = np.flatnonzero((z > 5) & (z > 1.5 * alone))
    best = on[np.lexsort((code[on], -z[on]))][:pairs]
    return np.unique(parts[:, best])


def learn(docs: DataFrame, labels: DataFrame, **options) -> FactorizationMachine:
    """_learn() in small batches."""
    with dropping_shuffles(docs.sparkSession):
        return _learn(docs, labels, **options)


def _learn(docs: DataFrame, labels: DataFrame, id_col: str = "doc_id", text_col: str = "text", label_col: str = "toxic", sample_rows: int = 20_000, terms: int = 1024, pairs: int = 256, reach: int = 6, buckets: int = 1 << 20) -> FactorizationMachine:
    """Fit on at most `sample_rows` labelled rows that are not held out (those of least id hash; the bound of this model).

    The sample's ids are few enough to broadcast; rows that repeat an id count
    once. The `terms` terms with the largest class difference get weights, and so do
    both parts of the `pairs` pairs within `reach` words that differ clearly more
    than their parts. Labels that are null or of unknown documents do not count;
    without any, scores are 0.5.
    """
    ids = labels.where(F.col(id_col).isNotNull() & F.col(label_col).isNotNull() & ~held_out(id_col)).select(F.col(id_col).alias("id"), F.col(label_col).cast("int").alias("y"))
    ids = ids.groupBy("id").agg(F.max("y").alias("y")).orderBy(F.xxhash64("id"), "id").limit(sample_rows)
    rows = docs.select(F.col(id_col).alias("id"), F.col(text_col).cast("string").alias("text")).join(F.broadcast(ids), "id")
    sample = written(rows.groupBy("id", "y").agg(F.min("text").alias("text")).select("y", "text"))
    by_class = {r["y"]: r["n"] for r in sample.groupBy("y").agg(F.count(F.lit(1)).alias("n")).collect()}
    n1, n0 = by_class.get(1, 0), sum(n for y, n in by_class.items() if y != 1)
    if not n1 or not n0:
        return FactorizationMachine(buckets, np.zeros(0, np.int64), 0.0, np.zeros(0), np.zeros((0, 1)))

    schema = StructType([StructField("y", IntegerType()), StructField("terms", ArrayType(IntegerType()))])

    def features(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in K.slices(batches, "text", 1 << 18):
            r, t = term_buckets(b.column(1), buckets)
            off = np.searchsorted(r, np.arange(b.num_rows + 1)).astype(np.int32)
            yield pa.record_batch([b.column(0), pa.ListArray.from_arrays(pa.array(off), pa.array(t.astype(np.int32)))], names=schema.names)

    counts = StructType([StructField("term", IntegerType()), StructField("pos", LongType()), StructField("neg", LongType())])

    def count(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        pos, neg = np.zeros(buckets, np.int64), np.zeros(buckets, np.int64)
        for b in features(batches):
            y = np.repeat(b.column(0).to_numpy(), np.diff(b.column(1).offsets.to_numpy()))
            t = b.column(1).flatten().to_numpy()
            pos += np.bincount(t[y == 1], minlength=buckets)
            neg += np.bincount(t[y != 1], minlength=buckets)
        any_ = np.flatnonzero(pos + neg > 0)
        yield pa.record_batch([pa.array(any_.astype(np.int32)), pa.array(pos[any_]), pa.array(neg[any_])], names=counts.names)

    # a row for each bucket that three rows of the sample have, at most
    found = sample.mapInArrow(count, counts).groupBy("term").agg(F.sum("pos").alias("pos"), F.sum("neg").alias("neg")).where("pos + neg >= 3").toArrow()
    term, pos, neg = (found[c].to_numpy() for c in ("term", "pos", "neg"))
    z = _z(pos, neg, n1, n0)
    on = np.flatnonzero(z > 3)
    alone = term[on[np.lexsort((term[on], -z[on]))][:terms]].astype(np.int64)
    together = _strong_pairs(sample, dict(zip(term.tolist(), z.tolist(), strict=True)), n1, n0, buckets, reach, pairs)
    used = np.union1d(alone, together).astype(np.int64)

    def narrow(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in features(batches):
            t = b.column(1).flatten().to_numpy().astype(np.int64)
            hit = K.in_sorted(t, used)
            row = np.repeat(np.arange(b.num_rows), np.diff(b.column(1).offsets.to_numpy()))[hit]
            off = np.searchsorted(row, np.arange(b.num_rows + 1)).astype(np.int32)
            yield pa.record_batch([b.column(0), pa.ListArray.from_arrays(pa.array(off), pa.array(t[hit].astype(np.int32)))], names=schema.names)

    few = sorted((r["y"], r["terms"]) for r in sample.mapInArrow(narrow, schema).collect())
    x = np.zeros((len(few), len(used)), dtype=np.uint8)
    for i, (_, t) in enumerate(few):
        x[i, np.searchsorted(used, t)] = 1
    return fit(x, np.array([y == 1 for y, _ in few], dtype=np.float64), used, buckets)


def score_documents(docs: DataFrame, model: FactorizationMachine, id_col: str = "doc_id", text_col: str = "text", keep: tuple[str, ...] = ()) -> DataFrame:
    """Per row: (id, held_out, score, predicted, *keep), keep being columns that ride along. Null and empty texts have no terms and get the bias's score; rows pass one by one, whatever repeats or other columns there are."""
    others = [c for c in keep if c != text_col]
    own = F.struct(F.col(id_col).alias("id"), *(F.col(c).alias(f"k{i}") for i, c in enumerate(others)))
    base = docs.select(own.alias("own"), F.coalesce(held_out(id_col), F.lit(False)).alias("held_out"), F.col(text_col).cast("string").alias("text"))
    with_text = text_col in keep  # a text is sent once and comes back as it was
    schema = StructType([base.schema[0], StructField("held_out", BooleanType()), StructField("score", DoubleType()), StructField("predicted", IntegerType()), *([base.schema["text"]] if with_text else [])])
    shared = docs.sparkSession.sparkContext.broadcast(model)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        m = shared.value
        for b in K.slices(batches, "text", 1 << 18):
            s = m.score(*term_buckets(b.column(2), m.buckets), b.num_rows)
            yield pa.record_batch([b.column(0), b.column(1), pa.array(s), pa.array((s >= 0.5).astype(np.int32)), *([b.column(2)] if with_text else [])], names=schema.names)

    back = {c: F.col(f"own.k{i}") for i, c in enumerate(others)} | {text_col: F.col("text")}
    return base.mapInArrow(run, schema).select(F.col("own.id").alias(id_col), "held_out", "score", "predicted", *(back[c].alias(c) for c in keep))
