"""SentencePiece encoding and decoding by a distinct-chunk table.

A chunk is a maximal run of whitespace markers with the text up to the next
run. When no piece of the model holds a marker after another character, merges
never join two chunks, so a text's ids are its chunks' ids in order: each
distinct chunk is segmented once and its ids are joined back by position. The
table lives in the Python worker, is filled batch by batch through the library
itself, is emptied when it outgrows its bound, and goes with its task, so that a
worker which is used again for something else does not hold it.
"""

from __future__ import annotations

import hashlib
import re
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from planreuse.llm import kernels as K

MARK = "▁"
_CHUNKS = re.compile(r" +[^ ]*|[^ ]+")


class ChunkTable:
    """Encoder and decoder over distinct chunks, equal to the library on whole texts.

    Raises ValueError for a model whose pieces cross markers or whose normalizer
    is not the identity with a dummy prefix, as chunks are then not independent.
    """

    def __init__(self, model_file: str, begin: bool = True, end: bool = True, most_chunks: int = 200_000):
        import sentencepiece

        self.sp = sentencepiece.SentencePieceProcessor(model_file=model_file)
        if any(re.search(f"[^{MARK}]{MARK}", self.sp.id_to_piece(i)) for i in range(self.sp.get_piece_size())):
            raise ValueError("a piece crosses a whitespace marker")
        probe = " a  \tbÅﬁ "
        if self.sp.decode(self.sp.encode(probe)) != probe:
            raise ValueError("the model's normalizer changes texts")
        self.head = np.array([self.sp.bos_id()] if begin else [], dtype="<u4").tobytes()
        self.tail = np.array([self.sp.eos_id()] if end else [], dtype="<u4").tobytes()
        self.lone = np.array([self.sp.piece_to_id(MARK)], dtype="<u4").tobytes()
        self.most = most_chunks
        self.ids: dict[str, bytes] = {}
        self.shown: dict[str, str] = {}

    @staticmethod
    def chunks(text: str) -> list[str]:
        """Chunks of a text, each without its first marker; markers are spaces here."""
        if not text:
            return []
        if MARK in text:
            text = text.replace(MARK, " ")
        got = text.split(" ")
        if "" not in got:
            return got
        return [c[1:] for c in _CHUNKS.findall(" " + text)]

    def learn(self, chunks: set[str]) -> None:
        if len(self.ids) + len(chunks) > self.most:
            self.ids.clear()
            self.shown.clear()
        new = [c for c in chunks if c not in self.ids]
        for c, ids in zip(new, self.sp.encode(new, num_threads=1), strict=True):
            self.ids[c] = np.array(ids, dtype="<u4").tobytes() if c else self.lone
        for c, text in zip(new, self.sp.decode([np.frombuffer(self.ids[c], "<u4").tolist() for c in new]), strict=True):
            self.shown[c] = " " + text if c else " "

    def encode(self, chunks: list[str]) -> bytes:
        """Ids as little-endian 32-bit integers; the chunks must have been learnt."""
        return self.head + b"".join(map(self.ids.__getitem__, chunks)) + self.tail

    def decode(self, chunks: list[str]) -> str:
        """What the library decodes from encode(chunks): the chunks' decoded texts without the dummy prefix."""
        return "".join(map(self.shown.__getitem__, chunks))[1:]


def encode_documents(docs: DataFrame, model_file: str, id_col: str = "doc_id", text_col: str = "text", begin: bool = True, end: bool = True, digest_only: bool = False) -> DataFrame:
    """Encode and decode each text: (id, n_tokens, ids, decoded), or with digest_only their SHA-256.

    Null text counts as empty: only the begin and end ids. Rows pass one by one,
    so ties, repeated rows, null ids and any other columns have no effect. The
    model file must be installed on every executor. No shuffle.
    """
    from pyspark.sql.types import BinaryType, LongType, StringType, StructField, StructType

    ids = [StructField("ids_sha256", StringType()), StructField("decoded_sha256", StringType())] if digest_only else [StructField("ids", BinaryType()), StructField("decoded", StringType())]
    schema = StructType([StructField(id_col, docs.schema[id_col].dataType), StructField("n_tokens", LongType()), *ids])

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        tab = ChunkTable(model_file, begin, end)
        for whole in batches:
            for at in range(0, whole.num_rows, 256):
                b = whole.slice(at, 256)
                cut = [tab.chunks(t or "") for t in b.column(1).to_pylist()]
                tab.learn(set().union(*cut))
                n, first, second = [], [], []
                for c in cut:
                    raw, text = tab.encode(c), tab.decode(c)
                    n.append(len(raw) // 4)
                    first.append(hashlib.sha256(raw).hexdigest() if digest_only else raw)
                    second.append(hashlib.sha256(text.encode()).hexdigest() if digest_only else text)
                yield pa.record_batch([b.column(0), pa.array(n, pa.int64()), pa.array(first), pa.array(second)], names=[f.name for f in schema])
        del tab
        K.give_back()

    return docs.select(F.col(id_col), F.col(text_col).cast("string").alias("text")).mapInArrow(run, schema)
