"""Document quality by co-training of two views.

The text view sees the hashed terms of a document's text. The metadata view sees
no word of it: source, language and length as recorded, and the page's layout (its
lines, word lengths, repetition and kinds of characters). Each
view's classifier, fitted on the labelled sample, labels the documents that it is
surest of, among all unlabelled ones, for the other one, round by round. What
was labelled enters a fit as sums over the documents, so none has to reach the
driver. The two calibrated views are then added up in logits, and all documents
are scored in one pass.
"""

from __future__ import annotations

import zlib
from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql.types import ArrayType, BinaryType, BooleanType, DoubleType, FloatType, IntegerType, LongType, StructField, StructType

from planreuse.llm import kernels as K
from planreuse.llm.store import written

TERMS, SHAPES, META = 512, 16, 256
_CLASS = np.zeros(256, dtype=np.int64)
for _kind, _chars in enumerate((b" \t", b"\r\n", b"0123456789", b".,;:!?'\"()-", b"#$%&*+/<=>@[]\\^_`{|}~")):
    _CLASS[list(_chars)] = _kind + 1
_CLASS[0x41:0x5B] = 6


def text_features(texts: pa.Array) -> tuple[np.ndarray, np.ndarray]:
    """Layout (rows by SHAPES) and terms (rows by TERMS); an empty text has only zeros."""
    w = K.find_words(texts)
    h = K.word_hashes(w, lower=True)
    n = len(w.first) - 1
    out = np.zeros((n, SHAPES + TERMS), dtype=np.float32)
    kinds = _CLASS[w.data]
    for i in range(n):
        a, b, p, q = w.doc_offsets[i], w.doc_offsets[i + 1], w.first[i], w.first[i + 1]
        if a == b:
            continue
        size, words = b - a, q - p
        c = np.bincount(kinds[a:b], minlength=7) / size
        out[i, :7] = c * 10
        out[i, 7] = np.log1p(words)
        if words:
            each, counts = np.unique(h[p:q], return_counts=True)
            lens = (w.ends[p:q] - w.starts[p:q]).astype(np.float64)
            out[i, 8:12] = (lens.mean() / 5, lens.std() / 5, len(each) / words * 3, counts.max() / words * 10)
            lines = bytes(w.data[a:b]).split(b"\n")
            out[i, 12:16] = (len(set(lines)) / len(lines) * 3, np.log1p(len(lines)), np.log1p(size / len(lines)), sum(x.rstrip()[-1:] in (b".", b"!", b"?") for x in lines) / len(lines))
            at = SHAPES + (each % np.uint64(TERMS)).astype(np.int64)
            np.add.at(out[i], at, np.log1p(counts))
            out[i, SHAPES:] /= np.linalg.norm(out[i, SHAPES:])
    return out[:, :SHAPES], out[:, SHAPES:]


def meta_features(columns: list[list]) -> np.ndarray:
    """Rows by META: hashed values of each column and of neighbouring columns together; numbers count by their power of two."""
    n = len(columns[0]) if columns else 0
    out = np.zeros((n, META), dtype=np.float32)
    for i in range(n):
        own = [f"{k}={'' if (v := c[i]) is None else int(np.log2(abs(v) + 1)) if isinstance(v, (int, float)) and np.isfinite(v) else v}" for k, c in enumerate(columns)]
        for x in [*own, *(f"{a}&{b}" for a, b in zip(own, own[1:], strict=False))]:
            out[i, zlib.crc32(x.encode()) % META] = 1
    return out


def views_of(texts: pa.Array, columns: list[list]) -> list[np.ndarray]:
    """The text view, and the metadata view: layout, then recorded values."""
    layout, terms = text_features(texts)
    return [terms, np.concatenate([layout, meta_features(columns)], axis=1)]


@dataclass
class Linear:
    weights: np.ndarray
    bias: float
    mean: np.ndarray
    scale: np.ndarray
    slope: float = 1.0
    shift: float = 0.0

    def raw(self, x: np.ndarray) -> np.ndarray:
        return ((x - self.mean) / self.scale) @ self.weights + self.bias

    def logit(self, x: np.ndarray) -> np.ndarray:
        return np.clip(self.slope * self.raw(x) + self.shift, -20, 20)


def _sigmoid(z: np.ndarray) -> np.ndarray:
    return 1 / (1 + np.exp(-np.clip(z, -30, 30)))


def fit_linear(x: np.ndarray, y: np.ndarray, steps: int = 150, ridge: float = 1e-3, rate: float = 0.05) -> Linear:
    """Logistic regression by Adam over all rows."""
    mean, scale = x.mean(0), x.std(0) + 1e-2
    z = ((x - mean) / scale).astype(np.float32)
    w, b = np.zeros(x.shape[1], np.float32), float(np.log((y.sum() + 0.5) / (len(y) - y.sum() + 0.5)))
    m = v = np.zeros(x.shape[1] + 1, np.float32)
    for t in range(1, steps + 1):
        e = (_sigmoid(z @ w + b) - y).astype(np.float32) / len(y)
        g = np.append(z.T @ e + ridge * w, e.sum())
        m, v = 0.9 * m + 0.1 * g, 0.99 * v + 0.01 * g * g
        d = rate * (m / (1 - 0.9**t)) / (np.sqrt(v / (1 - 0.99**t)) + 1e-8)
        w, b = w - d[:-1], b - float(d[-1])
    return Linear(w.astype(np.float64), b, mean, scale)


def calibrate(model: Linear, x: np.ndarray, y: np.ndarray) -> Linear:
    """Platt scaling on rows that the model was not fitted on."""
    r = model.raw(x)
    p = fit_linear(r[:, None], y, steps=200, ridge=1e-4)
    model.slope = float(p.weights[0] / p.scale[0])
    model.shift = float(p.bias - p.mean[0] * model.slope)
    if model.slope <= 0:  # no signal in this view: keep its prior
        model.slope, model.shift = 0.0, float(np.log((y.sum() + 0.5) / (len(y) - y.sum() + 0.5)))
    return model


@dataclass
class CoTrained:
    text: Linear | None
    meta: Linear | None
    prior: float


# --- all unlabelled documents ----------------------------------------------------------------

_BINS, _STEP = 1 << 15, 1024  # scores count by 1/1024 logit, up to 32 either way
_HEAD = 4 * SHAPES + (TERMS + META) // 8


def pack(views: list[np.ndarray]) -> list[bytes]:
    """A row's features in some hundred bytes: layout, bits of the terms and recorded values that are set, half-precision terms."""
    t, m = views
    terms = t.astype("<f2")
    on = terms != 0
    head = np.concatenate([np.ascontiguousarray(m[:, :SHAPES], "<f4").view(np.uint8).reshape(len(t), 4 * SHAPES), np.packbits(on, axis=1), np.packbits(m[:, SHAPES:] > 0, axis=1)], axis=1)
    ends = np.cumsum(on.sum(1))
    values = terms[on]
    return [h.tobytes() + values[a:b].tobytes() for h, a, b in zip(head, np.r_[0, ends[:-1]], ends, strict=True)]


def unpack(rows: pa.Array) -> list[np.ndarray]:
    parts = rows.to_pylist()
    head = np.frombuffer(b"".join(x[:_HEAD] for x in parts), np.uint8).reshape(len(parts), _HEAD)
    t = np.zeros((len(parts), TERMS), np.float32)
    on = np.unpackbits(head[:, 4 * SHAPES : 4 * SHAPES + TERMS // 8], axis=1).astype(bool)
    t[on] = np.frombuffer(b"".join(x[_HEAD:] for x in parts), "<f2")
    layout = np.ascontiguousarray(head[:, : 4 * SHAPES]).view("<f4")
    return [t, np.concatenate([layout, np.unpackbits(head[:, 4 * SHAPES + TERMS // 8 :], axis=1).astype(np.float32)], axis=1)]


@dataclass
class Picks:
    """What a view labels in a round: of either class the scores beyond a bin, and of that bin a share by id hash."""

    model: Linear
    salt: int
    up: tuple[int, float]
    down: tuple[int, float]

    def labels(self, x: np.ndarray, h: np.ndarray) -> np.ndarray:
        """1, 0, or -1 for rows that are not picked."""
        s = score_bins(self.model.raw(x))
        u = K.mix(h.view(np.uint64) ^ K.mix(np.array([self.salt], np.uint64))) / 2.0**64
        out = np.full(len(s), -1, np.int8)
        for y, sign, (least, share) in ((1, 1, self.up), (0, -1, self.down)):
            out[(sign * s > least) | ((sign * s == least) & (u < share))] = y
        return out


def score_bins(raw: np.ndarray) -> np.ndarray:
    return np.clip(np.rint(raw * _STEP), 1 - _BINS, _BINS - 1).astype(np.int64)


def border(counts: dict[int, int], wanted: int) -> tuple[int, float]:
    """counts: rows by bin of confidence, only bins above 0.9. The bin in which the `wanted` surest rows end, and the share of it that belongs to them."""
    for b in sorted(counts, reverse=True):
        if wanted <= counts[b]:
            return b, wanted / counts[b]
        wanted -= counts[b]
    return min(counts, default=_BINS) - 1, 0.0


def _given(x: list[np.ndarray], h: np.ndarray, history: list[list[Picks]]) -> tuple[list[np.ndarray], list[np.ndarray], np.ndarray]:
    """Per view the labels that the other one has given, those given in the last round, and which rows are still free. A row is free until a view picks it; both may pick it in one round."""
    free = np.ones(len(h), bool)
    given = [np.full(len(h), -1, np.int8) for _ in x]
    last = given
    for picks in history:
        last = [np.where(free, picks[1 - k].labels(x[1 - k], h), np.int8(-1)) for k in (0, 1)]
        for k in (0, 1):
            given[k] = np.where(last[k] >= 0, last[k], given[k])
        free &= (last[0] < 0) & (last[1] < 0)
    return given, last, free


def pack_unlabelled(docs: DataFrame, known: DataFrame, id_col: str, text_col: str, meta: tuple[str, ...]) -> DataFrame:
    """(h, f): id hash and packed features of every row with an id and without a label, kept as Parquet."""
    names = [f"m{i}" for i in range(len(meta))]
    base = docs.where(F.col(id_col).isNotNull()).select(F.col(id_col).alias("id"), F.xxhash64(id_col).alias("h"), F.col(text_col).cast("string").alias("text"), *(F.col(c).alias(a) for c, a in zip(meta, names, strict=True)))
    schema = StructType([base.schema["id"], StructField("h", LongType()), StructField("f", BinaryType())])

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in K.slices(batches, "text"):
            f = pack(views_of(b.column(2), [b.column(3 + i).to_pylist() for i in range(len(names))]))
            yield pa.record_batch([b.column(0), b.column(1), pa.array(f, pa.binary())], names=schema.names)

    return written(base.mapInArrow(run, schema).join(known.select("id"), "id", "left_anti").select("h", "f"))


def _chunks(batches: Iterator[pa.RecordBatch], most: int = 2000) -> Iterator[tuple[np.ndarray, list[np.ndarray]]]:
    for b in batches:
        for at in range(0, b.num_rows, most):
            c = b.slice(at, most)
            yield c.column(0).to_numpy(), unpack(c.column(1))


def pick_surest(pool: DataFrame, models: list[Linear], history: list[list[Picks]], wanted: tuple[int, int]) -> list[Picks]:
    """Each view's surest free rows of the whole pool, `wanted` of class 1 and of class 0, from counts of rows by score."""
    schema = "k int, s long, n long"
    shared = pool.sparkSession.sparkContext.broadcast((models, history))
    sure = int(np.ceil(np.log(9) * _STEP))

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        own, before = shared.value
        counts = np.zeros((2, 2 * _BINS), np.int64)
        for h, x in _chunks(batches):
            free = _given(x, h, before)[2]
            for k in (0, 1):
                counts[k] += np.bincount(score_bins(own[k].raw(x[k][free])) + _BINS, minlength=2 * _BINS)
        counts[:, _BINS - sure + 1 : _BINS + sure] = 0
        k, s = np.nonzero(counts)
        yield pa.record_batch([pa.array(k, pa.int32()), pa.array(s - _BINS, pa.int64()), pa.array(counts[k, s], pa.int64())], names=["k", "s", "n"])

    rows = pool.mapInArrow(run, schema).groupBy("k", "s").agg(F.sum("n").alias("n")).collect()
    out = []
    for k in (0, 1):
        sides = [{sign * r["s"]: r["n"] for r in rows if r["k"] == k and sign * r["s"] > 0} for sign in (1, -1)]
        out.append(Picks(models[k], 2 * len(history) + k + 1, *(border(c, n) for c, n in zip(sides, wanted, strict=True))))
    return out


def given_sums(pool: DataFrame, models: list[Linear], history: list[list[Picks]], curvature: bool) -> list[tuple[int, np.ndarray, np.ndarray | None]]:
    """Per view over all rows labelled by the other one: their number, the gradient of their logistic loss at the view's model, and with `curvature` the sum of outer products of the rows labelled in the last round."""
    schema = "k int, n long, g binary, q binary"
    sc = pool.sparkSession.sparkContext
    shared = sc.broadcast((models, history))

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        own, before = shared.value
        sizes = [len(m.weights) + 1 for m in own]
        n, g = [0, 0], [np.zeros(z) for z in sizes]
        q = [np.zeros((z, z) if curvature else 0) for z in sizes]
        for h, x in _chunks(batches):
            given, last, _ = _given(x, h, before)
            for k, m in enumerate(own):
                at = np.flatnonzero(given[k] >= 0)
                if not len(at):
                    continue
                z = standard(m, x[k][at])
                n[k] += len(at)
                g[k] += z.T @ (_sigmoid(z @ np.append(m.weights, m.bias)) - given[k][at])
                if curvature and (new := z[last[k][at] >= 0].astype(np.float32)).size:
                    q[k] += new.T @ new
        yield pa.record_batch([pa.array([0, 1], pa.int32()), pa.array(n, pa.int64()), pa.array([a.tobytes() for a in g], pa.binary()), pa.array([a.tobytes() for a in q], pa.binary())], names=["k", "n", "g", "q"])

    out = []
    # a task yields some MB, so there are few of them
    rows = pool.coalesce(max(1, min(64, sc.defaultParallelism))).mapInArrow(run, schema).collect()
    for k, m in enumerate(models):
        z = len(m.weights) + 1
        own = [r for r in rows if r["k"] == k]
        q = sum((np.frombuffer(r["q"]).reshape(z, z) for r in own), np.zeros((z, z))) if curvature else None
        out.append((sum(r["n"] for r in own), sum((np.frombuffer(r["g"]) for r in own), np.zeros(z)), q))
    return out


def standard(m: Linear, x: np.ndarray) -> np.ndarray:
    """Standardized rows with a last column of ones."""
    return np.c_[(x - m.mean) / m.scale, np.ones(len(x))]


def refit(m: Linear, x: np.ndarray, y: np.ndarray, weight: float, n: int, g: np.ndarray, q: np.ndarray, ridge: float = 1e-3, steps: int = 4) -> Linear:
    """Least loss of the labelled rows and of n rows of some weight each, whose loss is bounded from its gradient g at m and a quarter of their outer products q."""
    z, w0 = standard(m, x), np.append(m.weights, m.bias)
    w, total = w0, len(y) + weight * n
    r = ridge * total * np.append(np.ones(len(m.weights)), 1e-6)
    for _ in range(steps):
        p = _sigmoid(z @ w)
        down = z.T @ (p - y) + weight * (g + q @ (w - w0) / 4) + r * w
        w = w - np.linalg.solve(z.T @ (z * (p * (1 - p))[:, None]) + weight * q / 4 + np.diag(r + 1e-6 * total), down)
    return Linear(w[:-1], float(w[-1]), m.mean, m.scale)


def co_train(views: list[np.ndarray], y: np.ndarray, pool: DataFrame, rounds: int = 4, share: float = 0.05, passes: int = 2) -> CoTrained:
    """views: text and metadata features of the labelled rows, of which a fifth is kept for calibration; pool: all others, packed.

    A round picks a share of the pool for each view and takes `passes` passes
    over it for the fits. In a fit the whole pool counts at most as much as the
    labelled rows.
    """
    prior = float(np.log((y.sum() + 0.5) / (len(y) - y.sum() + 0.5)))
    if len(y) < 10 or y.min() == y.max():
        return CoTrained(None, None, prior)
    hold = np.arange(len(y)) % 5 == 0
    models = [fit_linear(v[~hold], y[~hold]) for v in views]
    size = pool.count()
    n = max(1, int(share * size))
    wanted = max(1, round(n * y.mean())), max(1, round(n * (1 - y.mean())))
    history: list[list[Picks]] = []
    q = [np.zeros((v.shape[1] + 1, v.shape[1] + 1)) for v in views]
    for _ in range(rounds if size else 0):
        history.append(pick_surest(pool, models, history, wanted))
        for i in range(passes):
            sums = given_sums(pool, models, history, curvature=i == 0)
            for k, (found, g, new) in enumerate(sums):
                q[k] = q[k] if new is None else q[k] + new
                models[k] = refit(models[k], views[k][~hold], y[~hold], min(1.0, (~hold).sum() / size), found, g, q[k])
    for k in (0, 1):
        calibrate(models[k], views[k][hold], y[hold])
    return CoTrained(models[0], models[1], prior)


def held_out(id_col: str):
    return F.crc32(F.col(id_col).cast("string").cast("binary")) % 5 == 0


def _features(rows: DataFrame, meta: tuple[str, ...]) -> list[np.ndarray]:
    """Labels, text features and metadata features of a bounded number of rows."""
    schema = StructType([StructField("y", IntegerType()), StructField("t", ArrayType(FloatType())), StructField("m", ArrayType(FloatType()))])
    names = [f"m{i}" for i in range(len(meta))]

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in K.slices(batches, "text"):
            t, m = views_of(b.column(1), [b.column(2 + i).to_pylist() for i in range(len(names))])
            yield pa.record_batch([b.column(0), *(pa.FixedSizeListArray.from_arrays(pa.array(a.ravel()), a.shape[1]).cast(pa.list_(pa.float32())) for a in (t, m))], names=schema.names)

    one = rows.groupBy("id", "y").agg(F.min(F.struct("text", *(F.col(c).alias(a) for c, a in zip(meta, names, strict=True)))).alias("r"))  # rows that repeat an id count once
    table = one.select("y", "r.*").mapInArrow(run, schema).toArrow()
    return [np.array(table["y"].to_pylist(), dtype=object), *(table[c].combine_chunks().flatten().to_numpy().reshape(table.num_rows, -1) if table.num_rows else np.zeros((0, n), np.float32) for c, n in (("t", TERMS), ("m", SHAPES + META)))]


def learn(docs: DataFrame, labels: DataFrame, id_col: str = "doc_id", text_col: str = "text", label_col: str = "quality", meta: tuple[str, ...] = ("source", "lang", "n_chars"), sample_rows: int = 6000, rounds: int = 4) -> CoTrained:
    """Fit on at most `sample_rows` labelled rows that are not held out, those of least id hash (their ids are broadcast), and on all unlabelled rows with an id."""
    known = labels.where(F.col(id_col).isNotNull() & F.col(label_col).isNotNull()).groupBy(F.col(id_col).alias("id")).agg(F.max(label_col).cast("int").alias("y"))
    ids = known.where(~held_out("id")).orderBy(F.xxhash64("id"), "id").limit(sample_rows)
    base = docs.select(F.col(id_col).alias("id"), F.col(text_col).cast("string").alias("text"), *meta)
    y, *views = _features(base.join(F.broadcast(ids), "id"), meta)
    order = np.lexsort((views[0].sum(1), y.astype(np.float64))) if len(y) else np.zeros(0, np.int64)
    spread = order[np.argsort(np.arange(len(order)) % 5, kind="stable")] if len(order) else order
    views, y = [v[spread] for v in views], y[spread].astype(np.float64)
    pool = pack_unlabelled(docs, known, id_col, text_col, meta) if rounds and len(y) else docs.sparkSession.createDataFrame([], "h long, f binary")
    return co_train(views, y, pool, rounds)


def score_documents(docs: DataFrame, model: CoTrained, id_col: str = "doc_id", text_col: str = "text", meta: tuple[str, ...] = ("source", "lang", "n_chars")) -> DataFrame:
    """Per row: (id, held_out, text_score, meta_score, score, predicted). Null texts count as empty, null metadata as a value of its own; without labels of both kinds all scores are the prior. Repeats and other columns have no effect."""
    names = [f"m{i}" for i in range(len(meta))]
    base = docs.select(F.col(id_col), F.coalesce(held_out(id_col), F.lit(False)).alias("held_out"), F.col(text_col).cast("string").alias("text"), *(F.col(c).alias(a) for c, a in zip(meta, names, strict=True)))
    schema = StructType([base.schema[0], StructField("held_out", BooleanType()), *(StructField(c, DoubleType()) for c in ("text_score", "meta_score", "score")), StructField("predicted", IntegerType())])
    shared = docs.sparkSession.sparkContext.broadcast(model)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        m = shared.value
        for b in K.slices(batches, "text"):
            if m.text is None:
                t = u = np.full(b.num_rows, m.prior)
            else:
                x, y = views_of(b.column(2), [b.column(3 + i).to_pylist() for i in range(len(names))])
                t, u = m.text.logit(x), m.meta.logit(y)
            both = _sigmoid(t + u - m.prior)
            yield pa.record_batch([b.column(0), b.column(1), pa.array(_sigmoid(t)), pa.array(_sigmoid(u)), pa.array(both), pa.array((both >= 0.5).astype(np.int32))], names=schema.names)

    return base.mapInArrow(run, schema)
