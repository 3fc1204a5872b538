"""Near-duplicate embeddings by spherical-cap filters.

A filter is a direction; a vector belongs to the cap of directions whose inner
product with it exceeds a bound. Directions are the products of small random
codes, one per block of a random rotation, so the list of all exceeding
directions is decoded block by block without visiting the others. Vectors are
joined on the filters they share and every candidate pair is verified in double
precision. A pair is counted in the first filter that it shares, whatever the
number of shared ones.

Several independent codes (`tables`) even out how many caps a vector has, about
tables * filters. The number of directions grows with the number of vectors of a
dimension, so that a direction's list stays as short; where that would make caps
narrower than `narrowest`, as in few dimensions, there are fewer directions.
Recall is measured in tests/llm on planted pairs; README has the figures.
"""

from __future__ import annotations

from collections.abc import Iterator
from dataclasses import dataclass
from functools import lru_cache

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql.types import LongType, StructField, StructType

from planreuse.llm.components import components, least_reached
from planreuse.llm.store import cut, dropping_shuffles, written


def cap_share(dims: int, bound: float) -> float:
    """Share of all directions whose inner product with a unit vector is at least the bound."""
    if dims < 2:
        return 0.5
    angle = np.linspace(0, np.pi, 20_001)
    weight = np.sin(angle) ** (dims - 2)
    return float(weight[angle <= np.arccos(bound)].sum() / weight.sum())


def code_size(dims: int, n: int, filters: float, tables: int, narrowest: float = 0.7, spread: float = 8.0, most: int = 4096) -> tuple[int, int, float, int]:
    """(words, blocks, filters, tables) for n vectors: spread * filters * n directions, but not so many that the caps of `filters` of them are narrower than `narrowest`.

    With more blocks a product code is less even, which twice as many tables of fewer filters each make up for.
    """
    directions = max(filters, min(2.0**37, spread * filters * max(1, n), filters / max(cap_share(dims, narrowest), 1e-300)))
    blocks = 1 if dims < 16 else 2
    while blocks * 8 < dims and directions ** (1 / blocks) > most:
        blocks += 1
    more = max(0, blocks - 2)
    return max(4, int(np.ceil(directions ** (1 / blocks)))), blocks, filters * 0.75**more, tables * 2**more


@dataclass
class ProductCode:
    rotation: np.ndarray  # dimensions by dimensions
    codes: list[np.ndarray]  # per block: words by block width, scaled so that a product is a unit vector
    bound: float

    @classmethod
    def draw(cls, dims: int, filters: float, words: int, blocks: int, seed: int = 11) -> ProductCode:
        rng = np.random.default_rng([seed, dims])
        q, _ = np.linalg.qr(rng.normal(size=(dims, dims)))
        codes = []
        for width in (len(x) for x in np.array_split(np.arange(dims), blocks)):
            c = rng.normal(size=(words, width))
            codes.append(c / np.linalg.norm(c, axis=1, keepdims=True) / np.sqrt(blocks))
        low, high = 0.0, 1.0
        share = min(0.5, filters / float(words) ** blocks)
        for _ in range(40):  # the bound whose cap has that share
            mid = (low + high) / 2
            low, high = (mid, high) if cap_share(dims, mid) > share else (low, mid)
        code = cls(q, codes, low)
        probe = rng.normal(size=(1000, dims))
        probe = probe / np.linalg.norm(probe, axis=1, keepdims=True) @ q
        for _ in range(8):  # the tail of a product code differs from the sphere's: fit the bound to the mean list size
            n = len(code.decode(probe)[0]) / len(probe)
            code.bound = min(0.999, max(0.05, code.bound + 0.7 * np.log(max(n, 0.05) / filters) / (dims * max(code.bound, 0.1))))
        return code

    def decode(self, v: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """All (row, filter) with inner product at least the bound; v is rotated. Block sums are pruned by the best that can follow."""
        parts = [p @ c.T for p, c in zip(np.split(v, np.cumsum([c.shape[1] for c in self.codes])[:-1], axis=1), self.codes, strict=True)]
        best = np.cumsum([np.zeros(len(v)), *(p.max(1) for p in parts[:0:-1])], axis=0)[::-1]
        row, word, total = np.arange(len(v)), np.zeros(len(v), np.int64), np.zeros(len(v))
        for i, p in enumerate(parts):
            grown = total[:, None] + p[row]
            r, c = np.nonzero(grown + best[i][row][:, None] >= self.bound)
            row, word, total = row[r], word[r] * p.shape[1] + c, grown[r, c]
        return row, word


def unit_vectors(arrays: pa.Array, dims: int) -> tuple[np.ndarray, np.ndarray]:
    """(rows that are usable vectors of this many dimensions, their unit vectors in double precision)."""
    off = arrays.offsets.to_numpy()
    flat = arrays.values
    known = np.ones(len(flat), dtype=bool) if not flat.null_count else flat.is_valid().to_numpy(zero_copy_only=False)
    x = flat.to_numpy(zero_copy_only=False).astype(np.float64)
    known &= np.isfinite(x)
    rows = np.flatnonzero((np.diff(off) == dims) & arrays.is_valid().to_numpy(zero_copy_only=False))
    if not len(rows) or not dims:
        return rows[:0], np.zeros((0, dims))
    at = off[rows][:, None] + np.arange(dims)
    m = x[at]
    m /= np.maximum(np.abs(m).max(1, initial=0, where=np.isfinite(m)), 1e-300)[:, None]
    norm = np.linalg.norm(m, axis=1)
    ok = known[at].all(1) & (norm > 0)
    return rows[ok], m[ok] / norm[ok][:, None]


@lru_cache(maxsize=64)
def _codes(dims: int, words: int, blocks: int, filters: float, tables: int) -> list[ProductCode]:
    """The same in every worker."""
    return [ProductCode.draw(dims, filters, words, blocks, seed=11 + i) for i in range(tables)]


def _rows_of(lists: pa.ListArray) -> list[np.ndarray]:
    flat, off = lists.values.to_numpy(zero_copy_only=False), lists.offsets.to_numpy()
    return [flat[a:b] for a, b in zip(off[:-1], off[1:], strict=True)]


_SMALL = 32


def similar_pairs(x: np.ndarray, group: np.ndarray, own: np.ndarray, same: np.ndarray, least: float) -> tuple[np.ndarray, np.ndarray]:
    """Row pairs of a group at `least` or more. Rows of a group are adjacent; where same is off, only rows of different blocks (own) meet."""
    out = []
    head = np.flatnonzero(np.r_[True, group[1:] != group[:-1]])
    size = np.diff(np.r_[head, len(group)])
    small = np.repeat(size <= _SMALL, size)
    for k in range(1, min(_SMALL, int(size.max(initial=0)))):
        a = np.flatnonzero(small[:-k] & (group[:-k] == group[k:]) & (same[:-k] | (own[:-k] != own[k:])))
        if len(a):
            ok = np.einsum("ij,ij->i", x[a], x[a + k]) >= least
            out.append((a[ok], a[ok] + k))
    for at, n in zip(head[size > _SMALL].tolist(), size[size > _SMALL].tolist(), strict=True):
        for i in range(at, at + n, 512):
            rows = np.arange(i, min(i + 512, at + n))
            r, c = np.nonzero(x[rows] @ x[i : at + n].T >= least)
            r, c = r + i, c + i
            ok = (r < c) & (same[r] | (own[r] != own[c]))
            out.append((r[ok], c[ok]))
    z = np.zeros(0, np.int64)
    return tuple(np.concatenate([p[k] for p in out]) if out else z for k in (0, 1))


def first_shared(lists: list[np.ndarray], f: int, r: np.ndarray, c: np.ndarray) -> np.ndarray:
    """Which of the row pairs share no filter before f. Rows are sets of bits over the earlier filters that two of them have."""
    rows = np.unique(np.concatenate([r, c]))
    earlier = [lists[i][lists[i] < f] for i in rows.tolist()]
    ids, counts = np.unique(np.concatenate(earlier), return_counts=True)
    ids = ids[counts > 1]
    bits = np.zeros((len(rows), len(ids) // 64 + 1), dtype=np.uint64)
    for i, e in enumerate(earlier):
        at = np.searchsorted(ids, e[np.isin(e, ids)])
        np.bitwise_or.at(bits[i], at // 64, np.uint64(1) << (at % 64).astype(np.uint64))
    a, b = np.searchsorted(rows, r), np.searchsorted(rows, c)
    out = np.ones(len(r), bool)
    for k in range(bits.shape[1]):
        out &= (bits[a, k] & bits[b, k]) == 0
    return out


def near_duplicates(vectors: DataFrame, id_col: str = "vec_id", vector_col: str = "embedding", least: float = 0.95, tables: int = 8, filters: float = 5, block: int = 1024) -> DataFrame:
    """Per row: (id, n_links, component_id, kept).

    Links join vectors of equal dimension whose cosine is `least` or more; each
    dimension has filters of its own. Null, empty or zero vectors and those with
    null or non-finite components link with nothing. Equal vectors are one class,
    whose members link with each other and share their other links. Rows without
    an id come back with no links and a null component; repeated ids count as
    vectors of their own. Filters of more than `block` vectors are split into
    pairs of blocks. Labels and other columns are not read.
    """
    base = vectors.select(F.col(id_col).cast("long").alias("id"), F.col(vector_col).alias("v"))
    bad = F.exists("v", lambda x: x.isNull() | F.isnan(x) | (F.abs(x) == float("inf")))
    fit = F.coalesce(F.col("id").isNotNull() & ~F.coalesce(bad, F.lit(True)) & F.exists("v", lambda x: x != 0), F.lit(False))
    usable = base.where(fit).withColumn("sig", F.xxhash64("v"))
    inv = F.bitwise_not
    with dropping_shuffles(vectors.sparkSession):
        reps = written(usable.groupBy("sig").agg(F.first("v").alias("v"), F.min("id").alias("lo"), F.count(F.lit(1)).alias("members")))
        # a row per distinct dimension
        sizes = {int(r["d"]): code_size(int(r["d"]), int(r["count"]), filters, tables) for r in reps.groupBy(F.size("v").alias("d")).count().collect()}
        links = cut(_links(reps.select("sig", "v", "members"), sizes, least, block))
        parts = components(links.select(F.col("sig").alias("a"), F.col("to").alias("b"))).withColumnRenamed("node", "sig")
        n = links.groupBy("sig").agg(F.sum("links").alias("links"))
        named = cut(reps.select("sig", "lo", "members").join(n, "sig", "left").join(parts, "sig", "left").select("sig", "lo", (F.col("members") - 1 + F.coalesce("links", F.lit(0))).alias("n_links"), F.coalesce("component", "sig").alias("part")))
        low = named.groupBy("part").agg(F.min("lo").alias("component_id")).select(inv("part").alias("key"), "component_id")
        of = cut(named.select(inv("part").alias("key"), "sig", "n_links").join(low, "key").select(inv("sig").alias("key"), "n_links", "component_id"))
    good = usable.select(inv("sig").alias("key"), "id").join(of, "key").select("id", "n_links", "component_id")
    out = good.unionByName(base.where(~fit).select("id", F.lit(0).cast("long").alias("n_links"), F.col("id").alias("component_id")))
    return out.select(F.col("id").alias(id_col), "n_links", "component_id", (F.col("id") == F.col("component_id")).alias("kept"))


def _links(reps: DataFrame, sizes: dict[int, tuple[int, int, float, int]], least: float, block: int) -> DataFrame:
    """Per filter, block pair and class: (sig, links, to), links being first found there and to another class that they reach."""
    entry = StructType([StructField("f", LongType()), StructField("sig", LongType())])

    def decode(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for whole in batches:
            for at in range(0, whole.num_rows, 500):
                b = whole.slice(at, 500)
                for dims in np.unique(np.diff(b.column(0).offsets.to_numpy())).tolist():
                    rows, x = unit_vectors(b.column(0), dims)
                    for i, code in enumerate(_codes(dims, *sizes[dims])):
                        row, f = code.decode(x @ code.rotation)
                        # fixed layout: dimension, table, direction
                        yield pa.record_batch([pa.array((np.int64(dims) << 44) + (np.int64(i) << 38) + f), b.column(1).take(pa.array(rows[row]))], names=entry.names)

    entries = written(reps.select("v", "sig").mapInArrow(decode, entry))
    lengths = entries.groupBy("f").count().where("count > 1").select(F.bitwise_not("f").alias("key"), F.ceil(F.col("count") / block).cast("int").alias("nb"))
    shared = written(entries.select(F.bitwise_not("f").alias("key"), "*").hint("merge").join(lengths, "key").drop("key"))
    lists = shared.groupBy("sig").agg(F.sort_array(F.collect_list("f")).alias("all"))
    full = shared.join(lists.join(reps, "sig"), "sig").withColumn("own", F.pmod(F.xxhash64("sig", F.lit(1)), "nb").cast("int"))
    # a vector of block i meets all blocks, in the tasks (i, j) and (j, i) with i <= j
    placed = full.withColumn("other", F.explode(F.sequence(F.lit(0), F.col("nb") - 1)))
    placed = placed.select("f", F.least("own", "other").alias("i"), F.greatest("own", "other").alias("j"), "own", "sig", "members", "v", "all")
    found = StructType([StructField("sig", LongType()), StructField("links", LongType()), StructField("to", LongType())])

    def solved(t: pa.Table) -> Iterator[pa.RecordBatch]:
        t = t.combine_chunks()
        f, i, j, own, sig, members = (t.column(k).to_numpy() for k in range(6))
        dims = f >> 44
        for d in np.unique(dims).tolist():
            at = np.flatnonzero(dims == d)
            vectors = t.column(6).combine_chunks().slice(int(at[0]), len(at))
            x = unit_vectors(vectors, d)[1]
            lists = _rows_of(t.column(7).combine_chunks().slice(int(at[0]), len(at)))
            group = np.cumsum(np.r_[0, (f[at][1:] != f[at][:-1]) | (i[at][1:] != i[at][:-1]) | (j[at][1:] != j[at][:-1])])
            r, c = similar_pairs(x, group, own[at], (i == j)[at], least)
            order = np.argsort(group[r], kind="stable")
            r, c = r[order], c[order]
            cuts = np.flatnonzero(np.r_[True, group[r][1:] != group[r][:-1], True]) if len(r) else np.zeros(1, np.int64)
            ok = [first_shared(lists, int(f[at][r[a]]), r[a:b], c[a:b]) for a, b in zip(cuts[:-1].tolist(), cuts[1:].tolist(), strict=True)]
            if ok:
                ok = np.concatenate(ok)
                r, c = r[ok], c[ok]
            links = np.bincount(r, members[at][c], len(at)) + np.bincount(c, members[at][r], len(at))
            on = np.flatnonzero(links)
            yield pa.record_batch([pa.array(sig[at][on]), pa.array(links[on].astype(np.int64)), pa.array(sig[at][least_reached(len(at), r, c)[on]])], names=found.names)

    def meet(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        held: list[pa.RecordBatch] = []
        for b in batches:
            if not b.num_rows:
                continue
            key = [b.column(k).to_numpy() for k in range(3)]
            new = np.flatnonzero(np.logical_or.reduce([k[1:] != k[:-1] for k in key]))
            last = int(new[-1]) + 1 if len(new) else 0
            if held and any(held[0].column(k)[0].as_py() != key[k][0] for k in range(3)):
                yield from solved(pa.Table.from_batches(held))
                held = []
            if last:
                yield from solved(pa.Table.from_batches([*held, b.slice(0, last)]))
                held = []
            held.append(b.slice(last))
        if held:
            yield from solved(pa.Table.from_batches(held))

    return placed.repartition("f", "i", "j").sortWithinPartitions("f", "i", "j").mapInArrow(meet, found)
