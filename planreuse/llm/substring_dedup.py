"""Substring dedup with prefix-partitioned suffix trees.

A repeat is a window of `window` words that another document has too. Suffixes
are word suffixes of documents; only what decides windows is put into trees:

1.  Each window is represented by its anchor, the inner k-gram of least hash, so
    equal windows have equal anchors at equal places. A suffix starts at every
    anchor; the windows that share it form a run, which holds the suffix as far
    as its windows go, with the words to the left of the anchor. Suffixes whose
    first k words occur in one document only cannot repeat and are left out.
2.  Runs of equal words are one content, whose least document is found first:
    in all other documents the whole run is a repeat. Copies, however many, thus
    put one suffix into a tree.
3.  Suffixes are dealt into groups by the words that they begin with. The prefix
    has variable length: k words, and where more than `group_rows` suffixes begin
    with those, the words of a whole window, so that a group is a single node.
4.  A k-word group becomes a pair of trees, of its suffixes to the right and of
    the words to the left, given by their sorted order and the numbers of words
    that neighbours have in common. For a window with `o` words before its anchor,
    the leaves below one internal node of depth window - o of the first tree
    and one of depth o of the second have the window in common; the least
    document below keeps it. Words are compared as words, not as hashes.
    A whole-window group needs no tree: its least document is an aggregate.
5.  Windows that are not their node's least document's merge into maximal
    repeats, which are removed.
"""

from __future__ import annotations

import hashlib
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql.types import BinaryType, IntegerType, LongType, StringType, StructField, StructType

from planreuse.llm import kernels as K

_GRAM = 10
_HELD = 200_000  # contents that a task remembers as sent


def _rows(**fields) -> StructType:
    return StructType([StructField(n, t) for n, t in fields.items()])


def _anchors(w: K.Words, h: np.ndarray, window: int, gram: int) -> tuple[np.ndarray, np.ndarray, np.ndarray, np.ndarray]:
    """Runs of windows with one anchor: (anchor hash, first window's word index, windows, words before the anchor in the first window)."""
    z = np.zeros(0, np.int64)
    g = K.ngram_hashes(h, gram)
    at = K.winnow(g, window - gram + 1)
    start = np.flatnonzero(K.window_starts(w.first, window)[: len(at)])
    if not len(start):
        return np.zeros(0, np.uint64), z, z, z
    pos = at[start]
    new = np.flatnonzero(np.r_[True, (pos[1:] != pos[:-1]) | (start[1:] != start[:-1] + 1)])
    return g[pos[new]], start[new], np.diff(np.r_[new, len(start)]), pos[new] - start[new]


def _anchor_rows(docs: DataFrame, window: int, gram: int) -> DataFrame:
    schema = _rows(anchor=LongType(), id=LongType(), at=IntegerType())

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in K.slices(batches, "text"):
            w = K.find_words(b.column(1))
            code, start, _, _ = _anchors(w, K.word_hashes(w), window, gram)
            row = np.searchsorted(w.first, start, "right") - 1
            yield pa.record_batch([pa.array(code.view(np.int64)), b.column(0).take(pa.array(row)), pa.array((start - w.first[row]).astype(np.int32))], names=schema.names)

    return docs.select("id", "text").mapInArrow(run, schema)


class _Runs:
    """The marked runs of a batch (id, h, text, marks), marks being (at, long): where a run begins and whether its anchor is too frequent for one group."""

    def __init__(self, b: pa.RecordBatch, window: int, gram: int, long: bool | None = None):
        self.words = w = K.find_words(b.column(2))
        h = K.word_hashes(w)
        code, start, n, lead = _anchors(w, h, window, gram)
        marks = b.column(3)
        own = np.repeat(np.arange(b.num_rows), np.diff(marks.offsets.to_numpy()))
        at, flag = (x.to_numpy(zero_copy_only=False) for x in marks.flatten().flatten())
        ok = at < w.counts[own]  # marks of another text under the same id
        if long is not None:
            ok &= flag == long
        on = K.in_sorted(start, np.sort(w.first[own[ok]] + at[ok]))
        self.code, self.start, self.n, self.lead = code[on], start[on], n[on], lead[on]
        self.row = np.searchsorted(w.first, self.start, "right") - 1
        self.size = self.n + window - 1
        self.content = [K.mix(K.span_hashes(h, self.start, self.size, i) + self.size.astype(np.uint64) * np.uint64(0x9E3779B97F4A7C15) + self.lead.astype(np.uint64)).view(np.int64) for i in (0, 1)]

    def raw(self, i: int) -> bytes:
        w = self.words
        return w.data[w.starts[self.start[i]] : w.ends[self.start[i] + self.size[i] - 1]].tobytes()


_SUFFIX = _rows(g=LongType(), c1=LongType(), c2=LongType(), id=LongType(), n=IntegerType(), lead=IntegerType(), words=BinaryType())


def _suffixes(marked: DataFrame, window: int, gram: int, long: bool) -> DataFrame:
    """A suffix for each content of a task, with the least id that the task has met."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        least: dict[tuple[int, int], int] = {}
        for b in K.slices(batches, "text"):
            r = _Runs(b, window, gram, long)
            ids = b.column(0).to_numpy()[r.row]
            new = []
            for i, c in enumerate(zip(*(x.tolist() for x in r.content), ids.tolist(), strict=True)):
                if c[2] < least.get(c[:2], c[2] + 1):
                    least[c[:2]] = c[2]
                    new.append(i)
            if len(least) > _HELD:
                least.clear()
            at = np.array(new, dtype=np.int64)
            yield pa.record_batch([pa.array(r.code.view(np.int64)[at]), *(pa.array(x[at]) for x in r.content), pa.array(ids[at]), *(pa.array(x[at].astype(np.int32)) for x in (r.n, r.lead)), pa.array([r.raw(i) for i in new], pa.binary())], names=_SUFFIX.names)

    return marked.select("id", "h", "text", "marks", "own").mapInArrow(run, _SUFFIX)


def _members(marked: DataFrame, window: int, gram: int) -> DataFrame:
    """Every marked run, by content: (c1, c2, id, h, at, n)."""
    schema = _rows(c1=LongType(), c2=LongType(), id=LongType(), h=LongType(), at=IntegerType(), n=IntegerType())

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in K.slices(batches, "text"):
            r = _Runs(b, window, gram)
            row = pa.array(r.row)
            yield pa.record_batch([*(pa.array(x) for x in r.content), b.column(0).take(row), b.column(1).take(row), pa.array((r.start - r.words.first[r.row]).astype(np.int32)), pa.array(r.n.astype(np.int32))], names=schema.names)

    return marked.select("id", "h", "text", "marks", "own").mapInArrow(run, schema)


def suffix_order(group: np.ndarray, words: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Sorted order of rows of word numbers (0 after their end) within groups, and how many words each has in common with the one before it; -1 across groups."""
    x = np.concatenate([group[:, None], words], axis=1).astype(">u4")
    order = np.argsort(np.ascontiguousarray(x).view(f"S{4 * x.shape[1]}").ravel(), kind="stable")
    y = x[order]
    same = np.concatenate([y[1:] == y[:-1], np.zeros((len(y) - 1, 1), bool)], axis=1) if len(y) else np.zeros((0, 1), bool)
    return order, np.r_[-1, same.argmin(axis=1) - 1]


def _nodes(order: np.ndarray, common: np.ndarray, depth: int) -> np.ndarray:
    """For each row the number of the internal node of this depth that it hangs below."""
    out = np.empty(len(order), dtype=np.int64)
    out[order] = np.cumsum(common < depth)
    return out


def deep_windows(group: np.ndarray, ids: np.ndarray, words: np.ndarray, first: np.ndarray, n: np.ndarray, lead: np.ndarray, window: int) -> tuple[np.ndarray, np.ndarray]:
    """(row, window of its run) of the windows that a smaller id has too. words: numbers, those of row i from first[i] on; lead: words before the anchor."""
    if not len(group):
        return group[:0], group[:0]
    j, p = np.arange(window), first + lead
    least = lead - n + 1  # words before the anchor in a run's last window
    take = lambda at, ok: np.where(ok, words[np.clip(at, 0, len(words) - 1)] + 1, 0)
    right = suffix_order(group, take(p[:, None] + j, j < (window - least)[:, None]))
    left = suffix_order(group, take(p[:, None] - 1 - j, j < lead[:, None]))
    rows, windows = [], []
    for o in range(int(least.min()), int(lead.max()) + 1):
        on = np.flatnonzero((least <= o) & (o <= lead))
        if len(on) < 2:
            continue
        key, at = np.unique(_nodes(*right, window - o)[on] * len(group) + _nodes(*left, o)[on], return_inverse=True)
        low = np.full(len(key), np.iinfo(np.int64).max)
        np.minimum.at(low, at, ids[on])
        late = on[ids[on] > low[at]]
        rows.append(late)
        windows.append(lead[late] - o)
    return tuple(np.concatenate(x).astype(np.int64) if x else np.zeros(0, np.int64) for x in (rows, windows))


_CONTENT = "c1 long, c2 long, lo long, spans array<struct<rel:int,n:int>>"


def _subtrees(suffixes: DataFrame, window: int) -> DataFrame:
    """Per content (c1, c2, lo, spans): its least document, and which runs of its windows a document before that one has."""

    def solved(t: pa.Table) -> pa.RecordBatch:
        g, c1, c2, ids = (t.column(i).to_numpy() for i in range(4))
        order = np.lexsort((ids, c2, c1, g))
        once = order[np.r_[True, (g[order][1:] != g[order][:-1]) | (c1[order][1:] != c1[order][:-1]) | (c2[order][1:] != c2[order][:-1])]]
        t = t.take(pa.array(once)).combine_chunks()
        g, c1, c2, ids, n, lead = (t.column(i).to_numpy().astype(np.int64) for i in range(6))
        spans: list[list[tuple[int, int]]] = [[] for _ in g]
        groups, at, size = np.unique(g, return_inverse=True, return_counts=True)
        some = np.flatnonzero(size[at] > 1)
        if len(some):
            lists = pc.ascii_split_whitespace(pa.chunked_array([t.column(6).combine_chunks().take(pa.array(some)).view(pa.string())])).combine_chunks()
            numbers = lists.flatten().dictionary_encode().indices.to_numpy()
            first = np.r_[0, np.cumsum(n[some] + window - 1)[:-1]]
            row, win = deep_windows(at[some], ids[some], numbers, first, n[some], lead[some], window)
            by = np.lexsort((win, row))
            row, win = some[row[by]], win[by]
            new = np.flatnonzero(np.r_[True, (row[1:] != row[:-1]) | (win[1:] != win[:-1] + 1)]) if len(row) else row
            for r, a, k in zip(row[new].tolist(), win[new].tolist(), np.diff(np.r_[new, len(row)]).tolist(), strict=True):
                spans[r].append((a, k))
        kind = pa.list_(pa.struct([("rel", pa.int32()), ("n", pa.int32())]))
        return pa.record_batch([pa.array(c1), pa.array(c2), pa.array(ids), pa.array([[{"rel": a, "n": k} for a, k in s] for s in spans], kind)], names=["c1", "c2", "lo", "spans"])

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        held: list[pa.RecordBatch] = []
        for b in batches:
            if not b.num_rows:
                continue
            g = b.column(0).to_numpy()
            last = int(np.searchsorted(g, g[-1]))  # the last group may go on
            if last or (held and held[0].column(0)[0].as_py() != g[0]):
                yield solved(pa.Table.from_batches([*held, *([b.slice(0, last)] if last else [])]))
                held = []
            held.append(b.slice(last))
        if held:
            yield solved(pa.Table.from_batches(held))

    return suffixes.repartition(F.col("g")).sortWithinPartitions("g").mapInArrow(run, _CONTENT)


def _single_nodes(suffixes: DataFrame, window: int) -> DataFrame:
    """The same for contents whose prefixes are whole windows: every node's least document is a partial aggregate before any shuffle."""
    schema = _rows(w1=LongType(), w2=LongType(), c1=LongType(), c2=LongType(), id=LongType(), rel=IntegerType())

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in K.slices(batches, "words"):
            w = K.find_words(b.column(6))
            h = K.word_hashes(w)
            n = b.column(4).to_numpy().astype(np.int64)
            row = np.repeat(np.arange(b.num_rows), n)
            rel = np.arange(n.sum()) - np.repeat(np.r_[0, np.cumsum(n)[:-1]], n)
            codes = [K.ngram_hashes(h, window, i)[w.first[row] + rel].view(np.int64) for i in (0, 1)]
            yield pa.record_batch([*(pa.array(c) for c in codes), *(b.column(i).take(pa.array(row)) for i in (1, 2, 3)), pa.array(rel.astype(np.int32))], names=schema.names)

    key = lambda a, b: (F.bitwise_not(a).alias("k1"), F.col(b).alias("k2"))
    nodes = suffixes.mapInArrow(run, schema)
    lo = suffixes.groupBy("c1", "c2").agg(F.min("id").alias("lo"))
    least = nodes.groupBy("w1", "w2").agg(F.min("id").alias("low")).select(*key("w1", "w2"), "low")
    again = nodes.select(*key("w1", "w2"), "c1", "c2", "id", "rel").hint("merge").join(least, ["k1", "k2"]).where("id > low")
    spans = again.groupBy("c1", "c2", "id").agg(F.collect_list(F.struct("rel", F.lit(1).alias("n"))).alias("spans"))
    return lo.join(spans.withColumnRenamed("id", "lo"), ["c1", "c2", "lo"], "left").select("c1", "c2", "lo", F.coalesce("spans", F.array().cast("array<struct<rel:int,n:int>>")).alias("spans"))


def repeated_windows(docs: DataFrame, window: int = 50, gram: int = _GRAM, group_rows: int = 32_768) -> DataFrame:
    """Runs of windows (id, h, at, n) that also start in a document with a smaller id. docs: (id, h, text, own) without nulls, h telling apart the texts of one id."""
    rows = _anchor_rows(docs, window, gram)
    counts = rows.groupBy("anchor").agg(F.min("id").alias("lo"), F.max("id").alias("hi"), F.count(F.lit(1)).alias("n")).where("lo < hi")
    # joined on a new expression, so that both sides are exchanged and a hot anchor's rows can be split
    shared = counts.select(F.bitwise_not("anchor").alias("key"), (F.col("n") > group_rows).alias("long"))
    marks = rows.select(F.bitwise_not("anchor").alias("key"), "id", "at").hint("merge").join(shared, "key")
    # all columns ride along, so that this exchange of texts is the one that the last step reads
    marked = docs.join(marks.groupBy("id").agg(F.collect_list(F.struct("at", "long")).alias("marks")), "id")
    contents = _subtrees(_suffixes(marked, window, gram, False), window).unionByName(_single_nodes(_suffixes(marked, window, gram, True), window))
    key = (F.bitwise_not("c1").alias("k1"), F.col("c2").alias("k2"))
    found = _members(marked, window, gram).select(*key, "id", "h", "at", "n").hint("merge").join(contents.select(*key, "lo", "spans"), ["k1", "k2"])
    whole = F.array(F.struct(F.lit(0).alias("rel"), "n"))
    each = found.where("id > lo or size(spans) > 0").select("id", "h", "at", F.explode(F.when(F.col("id") > F.col("lo"), whole).otherwise(F.col("spans"))).alias("s"))
    return each.select("id", "h", (F.col("at") + F.col("s.rel")).alias("at"), F.col("s.n").alias("n"))


def remove_repeats(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", window: int = 50, group_rows: int = 32_768, keep: tuple[str, ...] = (), with_text: bool = True) -> DataFrame:
    """Per document: (id, *keep, n_words, n_removed, kept, kept_sha256); kept holds the words left, joined by single spaces, or null with with_text off.

    Words are split at ASCII white space. A window of `window` words is repeated if
    its words also start in a document with a smaller id; its words go. All
    windows are judged on the input. Null text has no words; documents shorter
    than a window keep all. Rows that share an id never precede each other,
    whether their texts are equal or not; each is judged by its own text. Rows
    without an id neither lose nor cause anything. Only the named columns are
    read, whatever others are called.
    """
    base = docs.select(F.col(id_col).cast("long").alias("id"), F.coalesce(F.col(text_col).cast("string"), F.lit("")).alias("text"), F.struct(F.col(id_col).alias("id"), *(F.col(c).alias(f"k{i}") for i, c in enumerate(keep))).alias("own"))
    base = base.select("id", F.xxhash64("text").alias("h"), "text", "own")
    known = base.where("id is not null")
    spans = repeated_windows(known, window, group_rows=group_rows)
    spans = spans.groupBy("id").agg(F.collect_list(F.struct("h", "at", "n")).alias("spans"))
    none = F.lit(None).cast("array<struct<h:bigint,at:int,n:int>>").alias("spans")
    joined = known.join(spans, "id", "left").select("own", "h", "text", "spans").unionByName(base.where("id is null").select("own", "h", "text", none))
    schema = StructType([StructField("own", joined.schema["own"].dataType), StructField("n_words", LongType()), StructField("n_removed", LongType()), StructField("kept", StringType()), StructField("kept_sha256", StringType())])

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in K.slices(batches, "text"):
            n_words, n_removed, kept, sha = [], [], [], []
            for h, text, spans in zip(b.column(1).to_pylist(), b.column(2).to_pylist(), b.column(3).to_pylist(), strict=True):
                words = text.encode().split()
                n_words.append(len(words))
                if own := [(x["at"], x["n"]) for x in spans or () if x["h"] == h]:
                    at, n = np.array(own, dtype=np.int64).T
                    gone = K.flags_from_spans(at, at + n + window - 1, len(words))
                    words = [words[i] for i in np.flatnonzero(~gone).tolist()]
                n_removed.append(n_words[-1] - len(words))
                raw = b" ".join(words)
                sha.append(hashlib.sha256(raw).hexdigest())
                kept.append(raw.decode() if with_text else None)
            yield pa.record_batch([b.column(0), pa.array(n_words, pa.int64()), pa.array(n_removed, pa.int64()), pa.array(kept, pa.string()), pa.array(sha, pa.string())], names=schema.names)

    done = joined.mapInArrow(run, schema)
    return done.select(F.col("own.id").alias(id_col), *(F.col(f"own.k{i}").alias(c) for i, c in enumerate(keep)), "n_words", "n_removed", "kept", "kept_sha256")
