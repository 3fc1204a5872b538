"""Benchmark decontamination by winnowing.

Of each window of words the least k-gram hash is kept (Winnowing); two equal
windows keep the same one at the same place, so every shared span of a window's
length or more is found. Documents' fingerprints are joined with the
benchmark's, and a joined fingerprint is extended to the whole window, whose
words are compared as words: fingerprint and words together are the join's key.
Items shorter than a window are looked up as one window of their own length.

Most documents share nothing with the benchmark. A table of bits, of a size that
is bounded whatever the benchmark's, tells which fingerprints and windows the
benchmark can have; a document sends only such windows into the join. A full
table of bits lets more through and changes no result. Nothing else of the
benchmark is broadcast or collected.
"""

from __future__ import annotations

import math
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql.types import ArrayType, BinaryType, IntegerType, LongType, StringType, StructField, StructType

from planreuse.llm import kernels as K
from planreuse.llm.store import dropping_shuffles, written


def _joined(w: K.Words, i: int, n: int) -> bytes:
    """n words from word i, lower-cased, each ended by a zero byte."""
    data = w.data
    return b"".join(data[w.starts[k] : w.ends[k]].tobytes().lower() + b"\0" for k in range(i, i + n))


def window_prints(w: K.Words, h: np.ndarray, size: int, window: int, grams: int) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Of all windows of `size` words: (first word, fingerprint, a hash of the whole window)."""
    start = np.flatnonzero(K.window_starts(w.first, size))
    if not len(start):
        return start, np.zeros(0, np.uint64), np.zeros(0, np.uint64)
    whole = K.mix(K.ngram_hashes(h, size, 1)[start] + np.uint64(size))
    if size < window:
        return start, K.mix(K.ngram_hashes(h, size)[start] + np.uint64(size)), whole
    g = K.ngram_hashes(h, grams)
    return start, g[K.winnow(g, size - grams + 1)[start]], whole


_WINDOW = StructType([StructField("print", LongType()), StructField("words", BinaryType()), StructField("size", IntegerType()), StructField("whole", LongType()), StructField("item", StringType())])


def item_windows(items: DataFrame, item_col: str, text_col: str, window: int, grams: int) -> DataFrame:
    """Distinct windows of the benchmark: (print, words, size, whole, items), items in order."""
    own = items.select(F.col(item_col).cast("string").alias("item"), F.col(text_col).cast("string").alias("text")).where("item is not null and text is not null")

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in K.slices(batches, "text"):
            w = K.find_words(b.column(1), K.ALNUM_SEPARATORS)
            h = K.word_hashes(w, lower=True)
            sizes = np.minimum(w.counts, window)
            for size in np.unique(sizes[sizes > 0]).tolist():
                start, prints, whole = window_prints(w, h, size, window, grams)
                row = np.searchsorted(w.first, start, "right") - 1
                on = sizes[row] == size
                start, prints, whole, row = start[on], prints[on], whole[on], row[on]
                words = pa.array([_joined(w, i, size) for i in start.tolist()], pa.binary())
                yield pa.record_batch([pa.array(prints.view(np.int64)), words, pa.array(np.full(len(start), size, np.int32)), pa.array(whole.view(np.int64)), b.column(0).take(pa.array(row))], names=_WINDOW.names)

    return own.mapInArrow(run, _WINDOW).groupBy("print", "words", "size", "whole").agg(F.sort_array(F.collect_set("item")).alias("items"))


def bit_table(windows: DataFrame, most_bits: int) -> np.ndarray:
    """Bits of the fingerprints and windows by their leading bits: at most 2**most_bits."""
    n = windows.count()
    bits = max(6, min(most_bits, math.ceil(math.log2(32 * n + 1))))
    codes = windows.select(F.explode(F.array("print", "whole")).alias("c")).select(F.shiftrightunsigned("c", 64 - bits).alias("at"))
    words = codes.groupBy(F.shiftright("at", 6).alias("word")).agg(F.bit_or(F.expr("shiftleft(1L, cast(at & 63 as int))")).alias("bits")).toArrow()
    out = np.zeros(1 << (bits - 6), dtype=np.int64)
    out[words["word"].to_numpy()] = words["bits"].to_numpy()
    return out.view(np.uint64)


def in_bits(codes: np.ndarray, table: np.ndarray) -> np.ndarray:
    at = codes >> np.uint64(64 - 6 - int(math.log2(len(table))))
    return (table[(at >> np.uint64(6)).astype(np.int64)] >> (at & np.uint64(63)) & np.uint64(1)).astype(bool)


def row_keys(id_col: str, text_col: str) -> tuple[Column, Column]:
    """Two hashes (k1, k2) that rows of equal id and text share."""
    text = F.col(text_col).cast("string")
    return F.xxhash64(F.col(id_col), text).alias("k1"), F.xxhash64(text, F.lit(1)).alias("k2")


def contamination(docs: DataFrame, items: DataFrame, id_col: str = "doc_id", text_col: str = "text", item_col: str = "item_id", item_text: str = "text", window: int = 13, grams: int = 7, most_bits: int = 27, with_row_keys: bool = False) -> DataFrame:
    """Per document: (id, n_words, n_hit, n_items, items_sha256, contaminated).

    Words are the runs of digits, ASCII letters (A-Z lower-cased) and non-ASCII
    characters. Null or wordless documents have no words and are clean; null or
    wordless items and items without an id match nothing. Rows pass one by one:
    documents with repeated or null ids get a row each, judged by its own text; of
    repeated items the id counts once. Other columns are not read.

    most_bits: the table of bits takes 2**most_bits at most (16 MB), a word of 64
    of them being a row on the way to the driver. with_row_keys adds k1 and k2, what
    row_keys() gives for the row.
    """
    spark = docs.sparkSession
    base = docs.select(F.col(id_col).alias("id"), F.col(text_col).cast("string").alias("text"))
    base = base.select("id", *row_keys("id", "text"), "text")
    cand = StructType([StructField("at", IntegerType()), StructField("size", IntegerType()), StructField("print", LongType()), StructField("words", BinaryType())])
    schema = StructType([base.schema["id"], StructField("k1", LongType()), StructField("k2", LongType()), StructField("n_words", LongType()), StructField("cands", ArrayType(cand))])
    kind = pa.list_(pa.struct([("at", pa.int32()), ("size", pa.int32()), ("print", pa.int64()), ("words", pa.binary())]))
    with dropping_shuffles(spark):
        windows = written(item_windows(items, item_col, item_text, window, grams))
        sizes = [r["size"] for r in windows.select("size").distinct().collect()]
        shared = spark.sparkContext.broadcast(bit_table(windows, most_bits))

        def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
            for b in K.slices(batches, "text"):
                w = K.find_words(b.column(3), K.ALNUM_SEPARATORS)
                h = K.word_hashes(w, lower=True)
                cands: list[list[dict]] = [[] for _ in range(b.num_rows)]
                for size in sizes:
                    start, prints, whole = window_prints(w, h, size, window, grams)
                    on = in_bits(prints, shared.value)
                    on[on] = in_bits(whole[on], shared.value)
                    row = np.searchsorted(w.first, start[on], "right") - 1
                    for i, at, p in zip(row.tolist(), start[on].tolist(), prints[on].view(np.int64).tolist(), strict=True):
                        cands[i].append({"at": at - int(w.first[i]), "size": size, "print": p, "words": _joined(w, at, size)})
                yield pa.record_batch([*(b.column(i) for i in range(3)), pa.array(w.counts.astype(np.int64)), pa.array(cands, kind)], names=schema.names)

        rows = written(base.mapInArrow(run, schema))

    each = rows.where("size(cands) > 0").select("k1", "k2", F.explode("cands").alias("c"))
    each = each.select("k1", "k2", F.bitwise_not("c.print").alias("key"), "c.words", F.struct(F.col("c.at").alias("at"), (F.col("c.at") + F.col("c.size")).alias("to")).alias("span"))
    found = each.join(windows.select(F.bitwise_not("print").alias("key"), "words", "items"), ["key", "words"])
    # covered words, from spans in order
    covered = F.expr("aggregate(sort_array(spans), named_struct('upto', 0, 'n', 0L), (a, s) -> named_struct('upto', greatest(a.upto, s.to), 'n', a.n + greatest(0, s.to - greatest(a.upto, s.at))), a -> a.n)")
    by_row = found.groupBy("k1", "k2").agg(F.collect_set("span").alias("spans"), F.sort_array(F.array_distinct(F.flatten(F.collect_set("items")))).alias("names")).select("k1", "k2", covered.alias("n_hit"), "names")
    some = rows.where("size(cands) > 0").select("id", "k1", "k2", "n_words").join(by_row, ["k1", "k2"], "left").select("id", "k1", "k2", "n_words", F.coalesce("n_hit", F.lit(0).cast("long")).alias("n_hit"), F.coalesce("names", F.array().cast("array<string>")).alias("names"))
    none = rows.where("size(cands) = 0").select("id", "k1", "k2", "n_words", F.lit(0).cast("long").alias("n_hit"), F.array().cast("array<string>").alias("names"))
    return some.unionByName(none).select(
        F.col("id").alias(id_col), "n_words", "n_hit", F.size("names").cast("long").alias("n_items"), F.sha2(F.concat_ws(",", "names").cast("binary"), 256).alias("items_sha256"),
        ((F.col("n_hit") > 0) & (20 * F.col("n_hit") >= F.col("n_words"))).alias("contaminated"), *(["k1", "k2"] if with_row_keys else []),
    )
