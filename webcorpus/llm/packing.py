"""Packing: concatenate all documents' tokens and cut the stream into fixed windows.

Pass one tokenizes; every task writes its documents with their start inside the task's own stream (a running sum) to
a table in the shared folder, so that the numbers of both passes come from the same committed rows, whatever task
is run again. The totals of the partitions, one row each, get exclusive prefix sums: the partitions' global
offsets. Pass two adds the offset and cuts each document at multiples of the window; a document that crosses a
boundary leaves one record per window. Only the last window can be short.

Words repeat, so tokens are looked up per chunk between spaces in a bounded cache per worker; the tokenizer itself
sees each chunk that is not in the cache. That is exact because its pieces never cross white space.

Defined cases: null or empty text gives just the end id; rows with equal ids are packed each; an empty table packs to
no rows; a document longer than the window fills several.
"""

from __future__ import annotations

import os
import re
import zlib

import numpy as np
import pyarrow as pa
from pyspark import TaskContext
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from webcorpus.llm.common import kept, materialise, served, text_slices

WINDOW, END_ID, CACHE_ENTRIES = 2048, 1, 250_000
#: Letters that stay single under NFC and lower case to one letter each, with a run of marks.
PLAIN_WORD = re.compile(r"([A-Za-zÀ-ÖØ-öø-ÿ]+)([!-/:-@\[-`{-~]{0,64})")


class ChunkTokenizer:
    """Ids of a text as little-endian 16-bit (vocabularies up to 65,536) or 32-bit bytes, by cached chunks."""

    def __init__(self, path: str):
        os.environ["TOKENIZERS_PARALLELISM"] = "false"
        from tokenizers import Tokenizer

        self.tokenizer = Tokenizer.from_file(path)
        self.dtype = "<u2" if self.tokenizer.get_vocab_size() <= 1 << 16 else "<u4"
        self.new: dict[str, bytes] = {"": b""}
        self.old: dict[str, bytes] = {}
        self.plain = PLAIN_WORD if self._splits_words_off() else re.compile(r"(?!)()()")
        shown = [*range(33, 127), *range(161, 173), *range(174, 256)]  # fixed values: how the vocabulary writes bytes
        hidden = [b for b in range(256) if b not in shown]
        self.written = {chr(b): chr(b) for b in shown} | {chr(b): chr(256 + i) for i, b in enumerate(hidden)}
        self.words: dict[str, bytes] = {}
        self.old_words: dict[str, bytes] = {}
        self.marks: dict[str, bytes] = {}
        width = np.dtype(self.dtype).itemsize
        self.code = [i.to_bytes(width, "little") for i in range(1 << 8 * width if width == 2 else self.tokenizer.get_vocab_size())]

    def _splits_words_off(self) -> bool:
        """True if a run of letters and a following mark are pieces of their own, so that the merges apply to each."""
        return all(self._whole(a) + self._whole(b) == self._whole(a + b) for a in ("tests", "Été", "x") for b in (".", ",", "'", "###", "<|", ".'-_"))

    def _whole(self, text: str) -> bytes:
        return np.array(self.tokenizer.encode(text, add_special_tokens=False).ids, self.dtype).tobytes()

    def _learn(self, chunks: list[str]) -> None:
        """Letters with nothing but marks after them go straight to the merges; the rest through the whole tokenizer."""
        if len(self.words) >= CACHE_ENTRIES // 2:
            self.old_words, self.words = self.words, {}
        if len(self.marks) >= CACHE_ENTRIES // 2:
            self.marks.clear()
        rest, merges, words, old_words, marks, code = [], self.tokenizer.model.tokenize, self.words, self.old_words, self.marks, self.code
        for chunk in chunks:
            m = self.plain.fullmatch(chunk)
            if m is None:
                rest.append(chunk)
                continue
            word = m[1].lower()
            ids = words.get(word)
            if ids is None:
                ids = words[word] = old_words.get(word, b"")
            if not ids:
                as_bytes = word if word.isascii() else "".join(map(self.written.__getitem__, word.encode().decode("latin-1")))
                ids = words[word] = b"".join([code[t.id] for t in merges(as_bytes)])
            run = m[2]
            if run:
                if run not in marks:
                    marks[run] = self._whole(run)
                ids += marks[run]
            self.new[chunk] = ids
        self._learn_whole(rest)

    def _learn_whole(self, chunks: list[str]) -> None:
        for start in range(0, len(chunks), 4096):
            some = chunks[start : start + 4096]
            for chunk, enc in zip(some, self.tokenizer.encode_batch_fast(some, add_special_tokens=False)):
                self.new[chunk] = np.array(enc.ids, self.dtype).tobytes()

    def encode(self, texts: list[str]) -> list[bytes]:
        if len(self.new) >= CACHE_ENTRIES:
            self.old, self.new = self.new, {"": b""}
        split = [t.replace("\n", " ").split(" ") for t in texts]
        new, old = self.new, self.old
        missing = []
        for chunk in set().union(*split).difference(new):
            got = old.get(chunk)
            if got is None:
                missing.append(chunk)
            else:
                new[chunk] = got
        self._learn(missing)
        get = new.__getitem__
        return [b"".join(map(get, chunks)) for chunks in split]


_tokenizers: dict[str, ChunkTokenizer] = {}
kept[__name__] = _tokenizers.clear


def tokenizer(path: str) -> ChunkTokenizer:
    if path not in _tokenizers:
        _tokenizers[path] = ChunkTokenizer(path)
    return _tokenizers[path]


def tokenised(df: DataFrame, path: str, text_col: str, id_col: str, end_id: int) -> DataFrame:
    """Pass one: rows (id, _part, _start inside the partition, _n, _ids bytes)."""
    id_type = df.schema[id_col].dataType.simpleString()
    narrow = df.select(df[id_col].alias("_id"), df[text_col].cast("string").alias("_text"))

    def run(batches):
        tok, part, total = tokenizer(path), TaskContext.get().partitionId(), 0
        width = np.dtype(tok.dtype).itemsize
        end = np.array([end_id], tok.dtype).tobytes()
        for batch in batches:
            for some in text_slices(batch, 1):
                ids = [x + end for x in tok.encode([t or "" for t in some.column(1).to_pylist()])]
                n = np.fromiter((len(x) // width for x in ids), np.int64, len(ids))
                starts = total + np.cumsum(n) - n
                total += int(n.sum())
                parts = pa.array(np.full(len(ids), part, np.int64))
                yield pa.RecordBatch.from_arrays([some.column(0), parts, pa.array(starts), pa.array(n), pa.array(ids, pa.binary())], names=["_id", "_part", "_start", "_n", "_ids"])

    return narrow.mapInArrow(served(run), f"_id {id_type}, _part bigint, _start bigint, _n bigint, _ids binary")


def partition_offsets(tokens: DataFrame) -> DataFrame:
    """Exclusive prefix sums of the partitions' totals: one row per partition of pass one."""
    totals = tokens.groupBy("_part").agg(F.sum("_n").alias("_total"))
    upto = Window.orderBy("_part").rowsBetween(Window.unboundedPreceding, -1)
    return totals.select("_part", F.coalesce(F.sum("_total").over(upto), F.lit(0)).alias("_base"))


def pack(
    df: DataFrame,
    path: str,
    text_col: str = "text",
    id_col: str = "doc_id",
    window: int = WINDOW,
    end_id: int = END_ID,
    with_ids: bool = False,
) -> DataFrame:
    """Rows per piece: id, start, length, ids_crc32, doc_tokens, sequence_id, offset (and token_ids if asked for)."""
    tokens = materialise(tokenised(df, path, text_col, id_col, end_id), "packing")
    # one row per partition of pass one: its size follows the number of tasks, not the number of documents
    placed = tokens.join(F.broadcast(partition_offsets(tokens)), "_part").select("_id", (F.col("_base") + F.col("_start")).alias("_at"), "_ids")
    id_type = df.schema[id_col].dataType.simpleString()

    def run(batches):
        dtype = tokenizer(path).dtype
        for batch in batches:
            for some in text_slices(batch, 2):
                yield cut(some, dtype)

    def cut(batch, dtype):
        at = batch.column(1).to_numpy()
        rows, start, length, crc, doc, seq, off, out = [], [], [], [], [], [], [], []
        for i, raw in enumerate(batch.column(2)):
            ids = np.frombuffer(raw.as_buffer(), dtype)
            n, s, g = len(ids), 0, int(at[i])
            while s < n:
                k = min(n - s, window - (g + s) % window)
                piece = ids[s : s + k]
                rows.append(i), start.append(s), length.append(k), doc.append(n)
                seq.append((g + s) // window), off.append((g + s) % window)
                crc.append(zlib.crc32(piece.astype("<u4").tobytes()))
                if with_ids:
                    out.append(piece.astype(np.int32))
                s += k
        columns = [batch.column(0).take(pa.array(rows, pa.int64())), *(pa.array(x, pa.int64()) for x in (start, length, crc, doc, seq, off))]
        names = [id_col, "start", "length", "ids_crc32", "doc_tokens", "sequence_id", "offset"]
        if with_ids:
            columns.append(pa.array(out, pa.list_(pa.int32())))
            names.append("token_ids")
        return pa.RecordBatch.from_arrays(columns, names=names)

    schema = f"{id_col} {id_type}, start bigint, length bigint, ids_crc32 bigint, doc_tokens bigint, sequence_id bigint, `offset` bigint" + ", token_ids array<int>" * with_ids
    return placed.mapInArrow(served(run), schema)


def padding_report(pieces: DataFrame, window: int = WINDOW) -> DataFrame:
    """One row: sequences, tokens, padding after rounding the last, short sequence up to the window."""
    per = pieces.groupBy("sequence_id").agg(F.sum("length").alias("n"))
    short = F.when(F.pow(F.lit(2), F.round(F.log2("n"))) == F.col("n"), F.lit(0)).otherwise(F.lit(window) - F.col("n"))
    return per.agg(F.count("*").alias("sequences"), F.sum("n").alias("tokens"), F.coalesce(F.sum(short), F.lit(0)).alias("padding"))
