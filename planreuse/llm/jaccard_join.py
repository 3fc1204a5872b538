"""N-gram Jaccard self-join with set-relation skipping.

Each document is its set of word shingles; two link when their Jaccard
similarity reaches a threshold. Equal sets are one class. Classes are indexed by
the prefixes of their sets under a global order, common shingles last: two
linked sets share a shingle of both prefixes. A list is kept in order of
position, so its first set has the fewest rarer shingles and is the list's
leader: in a group of near copies, what all of them derive from. What keeps long
lists from being joined pair by pair are relations between sets:

*   The members' answers against their leader are computed first, where sizes
    and positions in the prefixes allow a link at all. They grow with the lists.
*   A list whose members those answers already connect is skipped as a whole; in
    the others, only members outside the list's main component go on.
*   What is left of a list is divided into blocks by set size, and a member skips
    the blocks whose sizes cannot match its own.
*   Two members' shared shingles are bounded from both sides by what each shares
    with the leader. Many pairs are decided by that, linked or not, without
    looking at the sets.
*   The others are bounded once more, from bitmaps of the sets (a sixteenth to an
    eighth of their bytes). Sets are sent only for pairs that this bound, too, lets
    link.

The result is the same as joining all pairs: a pair left out is connected
already, or cannot reach the threshold. Links are exact on 64-bit shingle
hashes; two sets of equal 64-bit digest and size count as equal.
"""

from __future__ import annotations

import math
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql.types import BinaryType, BooleanType, IntegerType, LongType, StructField, StructType

from planreuse.llm import kernels as K
from planreuse.llm.components import components
from planreuse.llm.store import cut, dropping_shuffles, written

_MOST_COMMON = 1 << 20  # entries of the table of common shingles that each worker holds (16 MB)
_FEW_PAIRS = 200_000  # some 50 bytes each when broadcast
_BITS = 4  # of a bitmap, per member of its set at least; under twice that


def shingle_sets(texts: pa.Array, k: int) -> list[np.ndarray]:
    """Sorted distinct shingle hashes of each text; fewer than k words make one shingle."""
    w = K.find_words(texts)
    h = K.word_hashes(w, lower=True)
    g = K.ngram_hashes(h, k)
    out = []
    for a, b in zip(w.first[:-1].tolist(), w.first[1:].tolist(), strict=True):
        if b - a >= k:
            out.append(np.unique(g[a : b - k + 1]))
        elif b > a:
            out.append(K.mix(K.ngram_hashes(h[a:b], b - a) + np.uint64(b - a)))
        else:
            out.append(np.zeros(0, np.uint64))
    return out


def digest(s: np.ndarray) -> int:
    """Signed 64-bit digest of a set."""
    with np.errstate(over="ignore"):
        x = np.array([K.mix(s).sum(dtype=np.uint64) + np.uint64(len(s)) * np.uint64(0x9E3779B97F4A7C15)], dtype=np.uint64)
    return int(K.mix(x).view(np.int64)[0])


def bitmap(s: np.ndarray) -> np.ndarray:
    """Packed bits, a power of two and eight at least, of which those are set that the low bits of the set's members name."""
    m = 8 << max(0, (_BITS * len(s) - 1).bit_length() - 3)
    on = np.zeros(m, dtype=np.uint8)
    on[s & np.uint64(m - 1)] = 1
    return np.packbits(on)


def most_shared(x: np.ndarray, nx: int, y: np.ndarray, ny: int) -> int:
    """Upper bound of the members that two sets of nx and ny share: a bit that one bitmap has alone stands for one member or more that the other set lacks."""
    while len(x) > len(y):
        x = x[: len(x) // 2] | x[len(x) // 2 :]
    while len(y) > len(x):
        y = y[: len(y) // 2] | y[len(y) // 2 :]
    return min(nx - int(np.bitwise_count(x & ~y).sum()), ny - int(np.bitwise_count(y & ~x).sum()))


def _rows(fields: dict[str, object]) -> StructType:
    return StructType([StructField(n, t) for n, t in fields.items()])


def _classes(docs: DataFrame, k: int) -> DataFrame:
    schema = _rows({"id": LongType(), "h": LongType(), "sig": LongType(), "n": IntegerType()})

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in K.slices(batches, "text"):
            sets = shingle_sets(b.column(1), k)
            yield pa.record_batch([b.column(0), b.column(2), pa.array([digest(s) if len(s) else None for s in sets], pa.int64()), pa.array([len(s) for s in sets], pa.int32())], names=schema.names)

    return docs.select("id", "text", F.xxhash64("text").alias("h")).mapInArrow(run, schema)


def _new_sets(batches: Iterator[pa.RecordBatch], k: int) -> Iterator[tuple[list[int], list[int], list[np.ndarray]]]:
    """Sets of a partition that did not occur in it before, with their digests and a document's id."""
    seen: set[int] = set()
    for b in K.slices(batches, "text"):
        sigs, ids, sets = [], [], []
        for id_, s in zip(b.column(0).to_pylist(), shingle_sets(b.column(1), k), strict=True):
            if len(s) and (d := digest(s)) not in seen:
                seen.add(d)
                sigs.append(d)
                ids.append(id_)
                sets.append(s)
        if sets:
            yield sigs, ids, sets


def _common(docs: DataFrame, k: int, least: int) -> tuple[np.ndarray, np.ndarray, int]:
    """Shingle cells (leading bits of the hash) in more than about `least` sets, with their counts.

    All shingles of all documents are counted, four bytes each in the shuffle. The
    bound rises in powers of two until the table fits _MOST_COMMON.
    """
    spark = docs.sparkSession
    bits = max(12, math.ceil(math.log2(max(1, int(spark.conf.get("spark.sql.shuffle.partitions"))))) + 4)
    packed = _rows({"bucket": IntegerType(), "cells": BinaryType()})
    found = _rows({"cell": LongType(), "n": LongType()})

    def pack(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        held: list[np.ndarray] = []

        def flush() -> pa.RecordBatch:
            x = np.sort(np.concatenate(held)) >> np.uint64(32 - bits)
            held.clear()
            top = (x >> np.uint64(32)).astype(np.int32)
            new = np.flatnonzero(np.r_[True, top[1:] != top[:-1]])
            off = np.r_[new, len(x)].astype(np.int32) * 4
            blob = pa.Array.from_buffers(pa.binary(), len(new), [None, pa.py_buffer(off.tobytes()), pa.py_buffer(x.astype(np.uint32).tobytes())])
            return pa.record_batch([pa.array(top[new]), blob], names=packed.names)

        for _, _, sets in _new_sets(batches, k):
            held += sets
            if sum(map(len, held)) > 1_500_000:
                yield flush()
        if held:
            yield flush()

    def count(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        held: list[np.ndarray] = []
        at = None

        def done() -> pa.RecordBatch:
            c, n = np.unique(np.concatenate(held), return_counts=True)
            on = n > least
            return pa.record_batch([pa.array((np.int64(at) << np.int64(32)) | c[on].astype(np.int64)), pa.array(n[on].astype(np.int64))], names=found.names)

        for b in batches:
            for bucket, blob in zip(b.column(0).to_pylist(), b.column(1), strict=True):
                if bucket != at and held:
                    yield done()
                    held = []
                at = bucket
                held.append(np.frombuffer(blob.as_buffer(), dtype=np.uint32))
        if held:
            yield done()

    cells = cut(docs.select("id", "text").mapInArrow(pack, packed).repartition("bucket").sortWithinPartitions("bucket").mapInArrow(count, found))
    total = 0
    for level, n in sorted(((r["level"], r["count"]) for r in cells.select(F.floor(F.log2("n")).alias("level")).groupBy("level").count().collect()), reverse=True):
        if total + n > _MOST_COMMON:
            least = max(least, (2 << level) - 1)
            break
        total += n
    rows = cells.where(F.col("n") > least).toPandas().sort_values("cell")
    return rows["cell"].to_numpy(dtype=np.int64, na_value=0), rows["n"].to_numpy(dtype=np.int64, na_value=0), bits


def prefix_length(n: int, percent: int) -> int:
    """A set of n needs at least ceil(percent * n / 100) shared members to link."""
    return n - -(-percent * n // 100) + 1


def _may_link(n1, p1, n2, p2, percent: int):
    """SQL: by sizes, and by what can follow the first shared shingle at these positions."""
    return F.expr(f"100L * least({n1}, {n2}) >= {percent}L * greatest({n1}, {n2}) and {100 + percent}L * (1 + least({n1} - {p1} - 1, {n2} - {p2} - 1)) >= {percent}L * ({n1} + {n2})")


_MEMBER = ("sig", "rep", "n", "pos")


def _index(docs: DataFrame, k: int, percent: int, common: tuple[np.ndarray, np.ndarray, int], block: int) -> DataFrame:
    """Index lists of two classes or more: (x, sig, rep, n, pos, salted, l_sig, l_rep, l_n, l_pos), l_ being the leader.

    rep is the id of one of the class's documents, the same in all lists. Lists of
    common shingles are salted into blocks with leaders of their own.
    """
    member = {"sig": LongType(), "rep": LongType(), "n": IntegerType(), "pos": IntegerType()}
    entry = _rows({"x": LongType(), "salt": IntegerType()} | member)
    listed = _rows({"x": LongType()} | member | {"salted": BooleanType()} | {f"l_{c}": t for c, t in member.items()})
    shared = docs.sparkSession.sparkContext.broadcast(common)

    def enter(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        cells, df, bits = shared.value
        level = np.floor(np.log2(np.maximum(df, 1))).astype(np.int64)
        for sigs, ids, sets in _new_sets(batches, k):
            xs, salts, own, ns, ps = [], [], [], [], []
            for sig, id_, s in zip(sigs, ids, sets, strict=True):
                p = prefix_length(len(s), percent)
                cell = (s >> np.uint64(32 - bits)).astype(np.int64)
                at = np.minimum(np.searchsorted(cells, cell), max(0, len(cells) - 1))
                hot = cells[at] == cell if len(cells) else np.zeros(len(s), bool)
                rare = np.flatnonzero(~hot)[:p]  # sets are in hash order
                pick = rare
                if len(rare) < p:
                    h = np.flatnonzero(hot)
                    pick = np.r_[rare, h[np.argsort(level[at[h]], kind="stable")][: p - len(rare)]]
                blocks = np.where(hot[pick], df[at[pick]] // block, 0) if len(cells) else np.zeros(len(pick), np.int64)
                power = np.int64(1) << np.ceil(np.log2(np.maximum(blocks, 1))).astype(np.int64)
                xs.append(s[pick])
                salts.append(np.where(blocks > 0, sig & (power - 1), -1))
                own.append(np.tile(np.array([[sig], [id_]], dtype=np.int64), len(pick)))
                ns.append(np.full(len(pick), len(s)))
                ps.append(np.arange(len(pick)))
            sig_, rep = np.concatenate(own, axis=1)
            yield pa.record_batch([pa.array(np.concatenate(xs).view(np.int64)), pa.array(np.concatenate(salts).astype(np.int32)), pa.array(sig_), pa.array(rep), *(pa.array(np.concatenate(c).astype(np.int32)) for c in (ns, ps))], names=entry.names)

    def lists(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        held: list[pa.RecordBatch] = []

        def solved(t: pa.Table) -> pa.RecordBatch:
            x, salt, sig, rep, n, pos = (t.column(i).to_numpy() for i in range(6))
            once = np.r_[True, (x[1:] != x[:-1]) | (salt[1:] != salt[:-1]) | (sig[1:] != sig[:-1])]
            x, salt, sig, rep, n, pos = (c[once] for c in (x, salt, sig, rep, n, pos))
            head = np.r_[True, (x[1:] != x[:-1]) | (salt[1:] != salt[:-1])]
            first = np.flatnonzero(head)[np.cumsum(head) - 1]
            size = np.diff(np.r_[np.flatnonzero(head), len(x)])[np.cumsum(head) - 1]
            keep = (size > 1) | (salt >= 0)
            out = [x, sig, rep, n, pos, salt >= 0, *(c[first] for c in (sig, rep, n, pos))]
            return pa.record_batch([pa.array(c[keep]) for c in out], names=listed.names)

        for b in batches:
            if not b.num_rows:
                continue
            x, salt = b.column(0).to_numpy(), b.column(1).to_numpy()
            new = np.flatnonzero((x[1:] != x[:-1]) | (salt[1:] != salt[:-1]))
            last = int(new[-1]) + 1 if len(new) else 0
            if held and (held[0].column(0)[0].as_py(), held[0].column(1)[0].as_py()) != (x[0], salt[0]):
                yield solved(pa.Table.from_batches(held).combine_chunks())
                held = []
            if last:
                yield solved(pa.Table.from_batches([*held, b.slice(0, last)]).combine_chunks())
                held = []
            held.append(b.slice(last))
        if held:
            yield solved(pa.Table.from_batches(held).combine_chunks())

    return docs.select("id", "text").mapInArrow(enter, entry).repartition("x", "salt").sortWithinPartitions("x", "salt", "pos", "sig", "rep").mapInArrow(lists, listed)


def _with_leaders(listed: DataFrame) -> DataFrame:
    """Blocks of one list get the first of their leaders. Salted lists are at most _MOST_COMMON, so their leaders are broadcast."""
    heads = listed.where("salted and sig = l_sig").groupBy("x").agg(F.min(F.struct("pos", "sig", "rep", "n")).alias("t"))
    return listed.join(F.broadcast(heads), "x", "left").select("x", *_MEMBER, *(F.coalesce(F.col(f"t.{c}"), F.col(f"l_{c}")).alias(f"l_{c}") for c in _MEMBER))


def _verify(pairs: DataFrame, docs: DataFrame, k: int, block: int) -> DataFrame:
    """Sizes and shared members of each pair: (a, a_rep, b, b_rep, na, nb, shared)."""
    return _meet(pairs, docs, k, block, False)


def _bounded(pairs: DataFrame, docs: DataFrame, k: int, block: int) -> DataFrame:
    """As _verify, but from bitmaps: shared is an upper bound."""
    return _meet(pairs, docs, k, block, True)


def _meet(pairs: DataFrame, docs: DataFrame, k: int, block: int, as_bitmaps: bool) -> DataFrame:
    """Sets, or bitmaps of them, are sent to the blocks of pairs (a, a_rep, b, b_rep) with the same b."""
    inv = F.bitwise_not
    hubs = pairs.groupBy("b").agg(F.first("b_rep").alias("b_rep"), F.ceil(F.count(F.lit(1)) / block).cast("int").alias("blocks"))
    members = pairs.select(inv("b").alias("key"), "a", "a_rep", "b").join(hubs.select(inv("b").alias("key"), "blocks"), "key").select(F.col("a").alias("sig"), F.col("a_rep").alias("rep"), F.col("b").alias("hub"), F.pmod(F.xxhash64("a"), "blocks").cast("int").alias("salt"))
    heads = hubs.select(F.col("b").alias("sig"), F.col("b_rep").alias("rep"), F.col("b").alias("hub"), F.explode(F.sequence(F.lit(0), F.col("blocks") - 1)).alias("salt"))
    roles = members.unionByName(heads).groupBy(F.col("rep").alias("id"), "sig").agg(F.collect_list(F.struct("hub", "salt")).alias("roles"))
    sent = _rows({"hub": LongType(), "salt": IntegerType(), "member": BooleanType(), "sig": LongType(), "rep": LongType(), "n": IntegerType(), "members": BinaryType()})
    result = _rows({"a": LongType(), "a_rep": LongType(), "b": LongType(), "b_rep": LongType(), "na": IntegerType(), "nb": IntegerType(), "shared": IntegerType()})

    def send(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        rows: list[tuple] = []
        size = 0

        def packed() -> pa.RecordBatch:
            return pa.record_batch([pa.array([r[i] for r in rows], t) for i, t in enumerate((pa.int64(), pa.int32(), pa.bool_(), pa.int64(), pa.int64(), pa.int32(), pa.binary()))], names=sent.names)

        for b in K.slices(batches, "text"):
            for s, sig, rep, own in zip(shingle_sets(b.column(0), k), b.column(1).to_pylist(), b.column(2).to_pylist(), b.column(3).to_pylist(), strict=True):
                if not len(s) or digest(s) != sig:
                    continue  # another text under the same id
                raw = (bitmap(s) if as_bitmaps else s).tobytes()
                for r in own:
                    rows.append((r["hub"], r["salt"], r["hub"] != sig, sig, rep, len(s), raw))
                    size += len(raw)
                    if size > 1 << 22:
                        yield packed()
                        rows, size = [], 0
        if rows:
            yield packed()

    def meet(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        hub, b_rep, nb, head = None, None, 0, None
        for b in batches:
            rows = []
            for h, member, sig, rep, n, raw in zip(*(b.column(i).to_pylist() for i in (0, 2, 3, 4, 5)), b.column(6), strict=True):
                s = np.frombuffer(raw.as_buffer(), dtype=np.uint8 if as_bitmaps else np.uint64)
                if not member:
                    hub, b_rep, nb, head = h, rep, n, s
                elif h == hub:
                    rows.append((sig, rep, h, b_rep, n, nb, most_shared(s, n, head, nb) if as_bitmaps else int(K.in_sorted(s, head).sum())))
            yield pa.record_batch([pa.array([r[i] for r in rows], f.dataType == LongType() and pa.int64() or pa.int32()) for i, f in enumerate(result)], names=result.names)

    if pairs.count() <= _FEW_PAIRS:  # a counted number: no text needs to be shuffled
        roles = F.broadcast(roles)
    texts = docs.join(roles, "id").select("text", "sig", "id", "roles")
    return texts.mapInArrow(send, sent).repartition("hub", "salt").sortWithinPartitions("hub", "salt", "member").mapInArrow(meet, result)


def _open_lists(starred: DataFrame, parts: DataFrame, first: DataFrame) -> DataFrame:
    """Rows of the lists whose members are in several components, with the list's main component and what a member shares with the leader (null where that was not computed)."""
    inv = F.bitwise_not
    named = starred.select(inv("sig").alias("key"), *starred.columns).join(parts.select(inv("node").alias("key"), "component"), "key", "left").drop("key").withColumn("part", F.coalesce("component", "sig")).drop("component")
    by_part = named.groupBy("x", "part").agg(F.count(F.lit(1)).alias("m"))
    mixed = by_part.groupBy("x").agg(F.max(F.struct("m", "part")).alias("main"), F.count(F.lit(1)).alias("parts")).where("parts > 1")
    open_ = named.select(inv("x").alias("key"), *named.columns).join(mixed.select(inv("x").alias("key"), F.col("main.part").alias("main")), "key").drop("key")
    with_leader = first.select(F.col("a").alias("sig"), F.col("b").alias("l_sig"), "shared")
    return open_.join(with_leader, ["sig", "l_sig"], "left").withColumn("shared", F.when(F.col("sig") == F.col("l_sig"), F.col("n")).otherwise(F.col("shared")))


def _pairs_left(open_: DataFrame, percent: int) -> DataFrame:
    """Pairs of open lists that lie in different components and may link: (a, a_rep, b, b_rep, sure); sure pairs are known to link from what they share with a leader."""
    width = 1.0001 * max(math.log(100 / percent), 1e-6)  # sets that may link are in the same block or in neighbouring ones
    size = F.floor(F.log("n") / width).cast("long")
    side = lambda df, p: df.select(*(F.col(c).alias(f"{p}_{c}") for c in df.columns))
    a = side(open_.where("part <> main").withColumn("block", F.explode(F.array(*(size + i for i in (-1, 0, 1))))), "a")
    b = side(open_.withColumn("block", size), "b")
    known = "(a_l_sig = b_l_sig and a_shared is not null and b_shared is not null)"
    low, high = "(a_shared + b_shared - a_l_n)", "(least(a_shared, b_shared) + least(a_n - a_shared, b_n - b_shared))"
    enough = lambda s: f"100L * {s} >= {percent}L * (a_n + b_n - {s})"
    met = a.join(
        b,
        (F.col("a_x") == F.col("b_x")) & (F.col("a_block") == F.col("b_block")) & F.expr("a_part <> b_part and (b_part = b_main or a_sig < b_sig)")
        & _may_link("a_n", "a_pos", "b_n", "b_pos", percent) & F.expr(f"not coalesce({known}, false) or {enough(high)}"),
    )
    sure = F.expr(f"coalesce({known} and {enough(low)}, false)")
    first = F.col("a_sig") < F.col("b_sig")
    ends = [F.when(first, F.col(x)).otherwise(F.col(y)).alias(z) for x, y, z in (("a_sig", "b_sig", "a"), ("a_rep", "b_rep", "a_rep"), ("b_sig", "a_sig", "b"), ("b_rep", "a_rep", "b_rep"))]
    return met.select(*ends, sure.alias("sure")).groupBy("a", "b").agg(F.first("a_rep").alias("a_rep"), F.first("b_rep").alias("b_rep"), F.max("sure").alias("sure"))


def jaccard_components(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", k: int = 4, percent: int = 85, common_over: int = 64, block: int = 256, with_text_key: bool = False) -> DataFrame:
    """Per document: (id, n_shingles, component_id), the least id reachable over links of at least `percent` % similarity.

    Words are split at ASCII white space, A-Z lower-cased. A document without
    words (or null) has an empty set, links with nothing and is its own component.
    Equal texts, repeated rows included, share a class; rows that share an id but
    not a text are documents of their own. Rows without an id come back with a
    null component and link nothing. Other columns are not read. with_text_key adds
    text_key, xxhash64 of the text (null as empty), which tells apart the rows of one id.
    """
    spark = docs.sparkSession
    inv = F.bitwise_not
    base = docs.select(F.col(id_col).cast("long").alias("id"), F.coalesce(F.col(text_col).cast("string"), F.lit("")).alias("text"))
    with dropping_shuffles(spark):
        known = base.where("id is not null")
        classes = cut(_classes(base, k))
        starred = _with_leaders(written(_index(known, k, percent, _common(known, k, common_over), block)))

        stars = cut(starred.where("sig <> l_sig").where(_may_link("n", "pos", "l_n", "l_pos", percent)).select(F.col("sig").alias("a"), F.col("rep").alias("a_rep"), F.col("l_sig").alias("b"), F.col("l_rep").alias("b_rep")).distinct())
        first = cut(_verify(stars, known, k, block))
        linked = f"100L * shared >= {percent}L * (na + nb - shared)"
        links = first.where(linked).select("a", "b")

        left = cut(_pairs_left(written(_open_lists(starred, components(links), first)), percent))
        near = cut(_bounded(left.where("not sure"), known, k, block).where(linked).select("a", "a_rep", "b", "b_rep").distinct())
        more = cut(_verify(near, known, k, block))
        parts = components(links.unionByName(left.where("sure").select("a", "b")).unionByName(more.where(linked).select("a", "b")))

        named = classes.where("sig is not null and id is not null").groupBy("sig").agg(F.min("id").alias("rep")).join(parts.withColumnRenamed("node", "sig"), "sig", "left").withColumn("part", F.coalesce("component", "sig"))
        least = named.groupBy("part").agg(F.min("rep").alias("component_id"))
        by_sig = cut(named.select(inv("part").alias("key"), "sig").join(least.select(inv("part").alias("key"), "component_id"), "key").select(inv("sig").alias("key"), "component_id"))
    out = classes.select(inv("sig").alias("key"), "id", "h", "n").join(by_sig, "key", "left")
    more = [F.col("h").alias("text_key")] if with_text_key else []
    return out.select(F.col("id").alias(id_col), F.col("n").cast("long").alias("n_shingles"), F.when(F.col("id").isNotNull(), F.coalesce("component_id", "id")).alias("component_id"), *more)
