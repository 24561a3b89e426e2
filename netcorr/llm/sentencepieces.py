"""SentencePiece encoding and decoding by a table of distinct chunks.

No piece of a suitable model has a whitespace marker behind any other character, so merges never cross from a word
into the next marker: a marked word (its run of markers and what follows) is segmented alike wherever it stands. A
task keeps a table of the distinct marked words it has met, segments each once with the library, and joins ids back
by position. Decoding joins the table's decoded chunks likewise. A model with pieces across markers, or one that does
not encode probes alike both ways, is refused by the table and encoded whole.
"""

from __future__ import annotations

import hashlib
import re
from collections.abc import Callable, Iterator
from functools import lru_cache

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql import types as T

from netcorr.llm.text import pieces

MARK = "▁"
#: Words beyond this many characters are segmented where they stand and not kept.
LONGEST_KEPT = 48
#: The table starts anew beyond this many entries, so a task's memory stays bounded.
MOST_KEPT = 1 << 18


def default_model() -> str:
    from netcorr import _tokenizer_assets

    return _tokenizer_assets.path("piece_bpe_32k.model")


class ChunkTable:
    """Segments of distinct marked words under one model."""

    def __init__(self, model: str):
        import sentencepiece

        self.sp = sentencepiece.SentencePieceProcessor(model_file=model)
        self.ids: dict[str, bytes] = {}
        self.text: dict[str, str] = {}
        self.bos = np.array([self.sp.bos_id()], "<u4").tobytes()
        self.eos = np.array([self.sp.eos_id()], "<u4").tobytes()
        # A marker alone, as at the end of "a ": the library would encode an empty text to nothing.
        self.ids[""], self.text[""] = np.array([self.sp.piece_to_id(MARK)], "<u4").tobytes(), " "
        self.exact = self._suits()

    def _suits(self) -> bool:
        sp = self.sp
        for i in range(sp.get_piece_size()):
            if MARK in sp.id_to_piece(i).lstrip(MARK):
                return False
        probes = ["", " ", "a", " a", "a ", "a  b", "  a   b  ", "a\tb\n c", "　x éé", f"x{MARK}y {MARK}z", "€ 1½ ﬁ"]
        return all(self._encode(p) == (np.array(sp.encode(p), "<u4").tobytes(), sp.decode(sp.encode(p))) for p in probes)

    @staticmethod
    def chunks(text: str) -> list[str]:
        """Marked words without their first marker, which the library itself puts before a text."""
        if MARK in text:
            text = text.replace(MARK, " ")
        if "  " in text or text[:1] == " " or text[-1:] == " ":
            return [c[1:] for c in re.findall(" +[^ ]*", " " + text)]
        return text.split(" ") if text else []

    def _segment(self, words: list[str]) -> list[tuple[bytes, str]]:
        ids = self.sp.encode(words, num_threads=1)
        # The library drops one marker at the start of what it decodes; inside a text it is a space.
        return [(np.array(i, "<u4").tobytes(), " " + t) for i, t in zip(ids, self.sp.decode(ids, num_threads=1))]

    def learn(self, words: list[str]) -> None:
        new = list({w for w in words if w not in self.ids and len(w) <= LONGEST_KEPT})
        if new:
            for w, (i, t) in zip(new, self._segment(new)):
                self.ids[w], self.text[w] = i, t

    def _encode(self, text: str) -> tuple[bytes, str]:
        words = self.chunks(text)
        self.learn(words)
        try:
            found, said = [self.ids[w] for w in words], [self.text[w] for w in words]
        except KeyError:
            found, said = [], []
            for w in words:
                i, t = (self.ids[w], self.text[w]) if w in self.ids else self._segment([w])[0]
                found.append(i)
                said.append(t)
        return b"".join(found), "".join(said)[1:]

    def encode(self, text: str) -> tuple[bytes, str]:
        """Ids as little-endian 32-bit integers, without begin and end, and the decoded text."""
        if not self.exact:
            ids = self.sp.encode(text)
            return np.array(ids, "<u4").tobytes(), self.sp.decode(ids)
        if len(self.ids) > MOST_KEPT:
            self.ids = {"": self.ids[""]}
            self.text = {"": self.text[""]}
        return self._encode(text)


@lru_cache(4)
def table_of(model: str) -> ChunkTable:
    return ChunkTable(model)


def _strings(batch: pa.RecordBatch, name: str) -> list[str]:
    return [x or "" for x in batch.column(batch.schema.get_field_index(name)).to_pylist()]


def encode(docs: DataFrame, model: str | None = None, text_col: str = "text", ids_col: str = "ids", begin: bool = True, end: bool = True) -> DataFrame:
    """docs with a column of ids (array of int), whole texts; null and empty texts have begin and end only.

    A column that has the name already is replaced.
    """
    model = model or default_model()
    schema = T.StructType([f for f in docs.schema.fields if f.name != ids_col] + [T.StructField(ids_col, T.ArrayType(T.IntegerType()))])

    def run(batches: Iterator[pa.RecordBatch]):
        table = table_of(model)
        for b in pieces(batches, text_col):
            lists = [np.frombuffer(table.bos * begin + table.encode(t)[0] + table.eos * end, "<i4") for t in _strings(b, text_col)]
            ends = np.concatenate(([0], np.cumsum([len(x) for x in lists])))
            ids = pa.ListArray.from_arrays(pa.array(ends, pa.int32()), pa.array(np.concatenate(lists), pa.int32()))
            keep = [i for i, n in enumerate(b.schema.names) if n != ids_col]
            yield pa.RecordBatch.from_arrays([*[b.column(i) for i in keep], ids], names=[*[b.schema.names[i] for i in keep], ids_col])

    return docs.mapInArrow(run, schema)


def decode(rows: DataFrame, model: str | None = None, ids_col: str = "ids", text_col: str = "decoded") -> DataFrame:
    """rows with the text of an id column, by the library's own decoder; null ids give null."""
    model = model or default_model()
    schema = T.StructType([f for f in rows.schema.fields if f.name != text_col] + [T.StructField(text_col, T.StringType())])

    def run(batches: Iterator[pa.RecordBatch]):
        sp = table_of(model).sp
        for b in batches:
            lists = b.column(b.schema.get_field_index(ids_col)).to_pylist()
            said = [None if x is None else sp.decode(x) for x in lists]
            keep = [i for i, n in enumerate(b.schema.names) if n != text_col]
            yield pa.RecordBatch.from_arrays([*[b.column(i) for i in keep], pa.array(said, pa.string())], names=[*[b.schema.names[i] for i in keep], text_col])

    return rows.mapInArrow(run, schema)


def round_trip(docs: DataFrame, model: str | None = None, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """(doc_id, n_tokens, ids_sha256, decoded_sha256) of every row: ids with begin and end, and their decoded text.

    Null texts are empty; whole texts are encoded, however long; rows that repeat and null ids are rows like any; other
    columns are ignored, whatever their names; an empty table gives no rows.
    """
    model = model or default_model()

    def run(batches: Iterator[pa.RecordBatch]):
        table = table_of(model)
        for b in pieces(batches, "text"):
            n, ids_sha, text_sha = [], [], []
            for t in _strings(b, "text"):
                ids, said = table.encode(t)
                ids = table.bos + ids + table.eos
                n.append(len(ids) // 4)
                ids_sha.append(hashlib.sha256(ids).hexdigest())
                text_sha.append(hashlib.sha256(said.encode()).hexdigest())
            yield pa.RecordBatch.from_arrays([b.column(0), pa.array(n, pa.int64()), pa.array(ids_sha), pa.array(text_sha)], names=["doc_id", "n_tokens", "ids_sha256", "decoded_sha256"])

    return docs.select(F.col(id_col).cast("long").alias("doc_id"), F.col(text_col).cast("string").alias("text")).mapInArrow(
        run, "doc_id long, n_tokens long, ids_sha256 string, decoded_sha256 string"
    )


def op1_sentencepiece(spark: SparkSession, sf_dir: str) -> DataFrame:
    return round_trip(spark.read.parquet(f"{sf_dir}/documents.parquet"))


QUERIES: dict[str, Callable] = {"op1_sentencepiece": op1_sentencepiece}
