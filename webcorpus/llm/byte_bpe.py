"""Byte-level BPE by monoid tree reduction.

A piece of text is cut in two down to single bytes, at the largest power of two below its length, and neighbours are joined up the tree.
Short nodes are remembered, and as they begin at multiples of their size, words with a common beginning share them. A join re-encodes a
window of tokens on both sides of the seam, by plain merges in the order of ranks, and grows it until both window edges are stable: the token left of the window followed by
the window's first token, and the window's last token followed by its right neighbour, must each encode to exactly themselves. A
token sequence whose neighbours all pass that test is the greedy encoding of its bytes, so nothing outside the window can change.
Joining is associative, the empty sequence is neutral, and decoding is concatenation up the same tree. Encodings of two neighbours are
remembered, so most joins are one look-up. A piece that is a token as a whole is that token.

Texts are cut only where no piece of the splitting pattern can cross (before a single space between two
characters that aren't white space), every such chunk is encoded once and kept, without its space, in a bounded cache per worker.
Only chunks without white space at their ends are kept, so a text whose chunks are all found needs no look at its spaces.

Defined cases: null or empty text has no tokens; a text of any length is one row's work; repeated rows repeat their
answer; an empty table gives an empty result.
"""

from __future__ import annotations

import base64
import gc
import hashlib
import re

import pyarrow as pa
import regex
from pyspark.sql import DataFrame

from webcorpus.llm.common import over_texts

#: Pieces, chunks, nodes and pairs of tokens a worker remembers before it forgets the older half.
CACHE_ENTRIES = 250_000
#: Bytes of the longest node that is remembered, characters of the longest piece or chunk.
NODE_BYTES, KEPT_CHARS = 8, 64

#: Chunks that the pattern plainly splits in a word and a run of marks.
_WORD = re.compile(r"(\x20?[A-Za-zÀ-ÖØ-öø-ÿ]+)([!-/:-@\[-`{-~]*)")
_CUT = re.compile(r"(?<=\S)(?=\x20\S)")


class BytePairTree:
    def __init__(self, ranks: dict[bytes, int], pattern: str):
        self.ranks = ranks
        self.byte = [ranks[bytes([b])] for b in range(256)]
        self.never = max(ranks.values()) + 1
        self.joins = 0
        self.split = regex.compile(pattern)
        self.bytes_of = {i: b for b, i in ranks.items()}
        self.written = {i: str(i) for i in self.bytes_of}
        self._pairs: list[dict[tuple[int, int], tuple[int, ...]]] = [{}, {}]
        self._nodes: list[dict[bytes, tuple[int, ...]]] = [{}, {}]
        self._pieces: list[dict[str, tuple[int, ...]]] = [{}, {}]
        self._chunks: list[dict[str, tuple[str, int, bytes]]] = [{}, {}]

    # -- monoid

    def merge(self, data: bytes) -> tuple[int, ...]:
        """Greedy merges, lowest rank first, leftmost on ties."""
        rank, never = self.ranks.get, self.never
        parts = [data[i : i + 1] for i in range(len(data))]
        joined = [rank(a + b, never) for a, b in zip(parts, parts[1:])]
        while joined and (best := min(joined)) != never:
            at = joined.index(best)
            parts[at : at + 2] = [parts[at] + parts[at + 1]]
            del joined[at]
            if at:
                joined[at - 1] = rank(parts[at - 1] + parts[at], never)
            if at < len(joined):
                joined[at] = rank(parts[at] + parts[at + 1], never)
        return tuple(map(self.ranks.__getitem__, parts))

    def two(self, a: int, b: int) -> tuple[int, ...]:
        """The encoding of two tokens' bytes."""
        new, old = self._pairs
        got = new.get((a, b))
        if got is None:
            got = old.get((a, b))
            if got is None:
                got = self.merge(self.bytes_of[a] + self.bytes_of[b])
            if len(new) >= CACHE_ENTRIES:
                self._pairs = [{}, new]
                new = self._pairs[0]
            new[a, b] = got
        return got

    def stable(self, a: int, b: int) -> bool:
        return self.two(a, b) == (a, b)

    def join(self, left: tuple[int, ...], right: tuple[int, ...]) -> tuple[int, ...]:
        if not left or not right:
            return left or right
        self.joins += 1
        pairs, two = self._pairs[0], self.two
        seam = left[-1], right[0]
        window = pairs.get(seam) or two(*seam)
        if window == seam:
            return left + right
        i = j = 1
        while True:
            left_ok = right_ok = True
            if i < len(left):
                edge = left[-i - 1], window[0]
                left_ok = (pairs.get(edge) or two(*edge)) == edge
            if j < len(right):
                edge = window[-1], right[j]
                right_ok = (pairs.get(edge) or two(*edge)) == edge
            if left_ok and right_ok:
                return left[: len(left) - i] + window + right[j:]
            i, j = min(len(left), i + (not left_ok) * i), min(len(right), j + (not right_ok) * j)
            window = self._short(self.decode(left[len(left) - i :] + right[:j]), self.merge)

    def _short(self, data: bytes, make) -> tuple[int, ...]:
        """``make(data)``, remembered if there are few bytes."""
        new, old = self._nodes
        got = new.get(data)
        if got is None:
            got = old.get(data) or make(data)
            if len(data) <= NODE_BYTES:
                if len(new) >= CACHE_ENTRIES:
                    self._nodes = [{}, new]
                self._nodes[0][data] = got
        return got

    def _halved(self, data: bytes) -> tuple[int, ...]:
        cut = 1 << (len(data) - 1).bit_length() - 1
        return self.join(self.reduced(data[:cut]), self.reduced(data[cut:]))

    def reduced(self, data: bytes) -> tuple[int, ...]:
        """The tree over the bytes; its depth is the logarithm of their number."""
        if len(data) < 2:
            return (self.byte[data[0]],) if data else ()
        return self._nodes[0].get(data) or self._short(data, self._halved)

    def encode_piece(self, data: bytes) -> tuple[int, ...]:
        whole = self.ranks.get(data)
        return self.reduced(data) if whole is None else (whole,)

    def decode(self, ids) -> bytes:
        return b"".join(map(self.bytes_of.__getitem__, ids))

    # -- texts

    def _piece(self, piece: str) -> tuple[int, ...]:
        new, old = self._pieces
        got = new.get(piece)
        if got is None:
            got = old.get(piece)
            if got is None:
                got = self.encode_piece(piece.encode())
            if len(piece) <= KEPT_CHARS:
                if len(new) >= CACHE_ENTRIES:
                    self._pieces = [{}, new]
                    new = self._pieces[0]
                new[piece] = got
        return got

    def encode(self, text: str) -> list[int]:
        out: list[int] = []
        for piece in self.split.findall(text):
            out += self._piece(piece)
        return out

    def _chunk(self, chunk: str) -> tuple[str, int, bytes]:
        word = _WORD.fullmatch(chunk)
        if word is None:
            ids = self.encode(chunk)
        else:
            ids = self._piece(word[1])
            if word[2]:
                ids += self._piece(word[2])
        return ",".join(map(self.written.__getitem__, ids)), len(ids), self.decode(ids)

    @staticmethod
    def _tight(rest: str) -> bool:
        return rest != "" and not (rest[0].isspace() or rest[-1].isspace())

    def _found(self, rests: list[str]) -> list[tuple[str, int, bytes]] | None:
        """The rows of chunks that are a space and one of ``rests`` each; None if white space is at an end of one."""
        out: list[tuple[str, int, bytes]] = []
        for start in range(0, len(rests), CACHE_ENTRIES):
            some = rests[start : start + CACHE_ENTRIES]
            new, old = self._chunks
            if len(new) >= CACHE_ENTRIES:
                new, old = self._chunks = [{}, new]
            missing, long = set(some).difference(new), []
            if not all(map(self._tight, missing)):
                return None
            for rest in missing:
                got = old.get(rest)
                if got is None:
                    got = self._chunk(" " + rest)
                    if len(rest) > KEPT_CHARS:
                        long.append(rest)
                new[rest] = got
            out += map(new.__getitem__, some)
            for rest in long:
                del new[rest]
        return out

    def rows(self, text: str) -> list[tuple[str, int, bytes]]:
        """Per chunk, in order: ids as text, their number, and the bytes they decode to."""
        if not text:
            return []
        first, *rests = text.split(" ")
        if not rests:
            return [self._chunk(text)]
        last = rests.pop()
        if not (first[-1:].isspace() or last == "" or last[0].isspace()):
            found = self._found(rests)
            if found is not None:
                return [*([self._chunk(first)] if first else ()), *found, self._chunk(" " + last)]
        return [self._chunk(x) for x in _CUT.split(text)]


def load_ranks(path: str) -> dict[bytes, int]:
    with open(path, "rb") as f:
        return {base64.b64decode(a): int(b) for a, b in map(bytes.split, f)}


_trees: dict[tuple[str, str], BytePairTree] = {}


def tree(path: str, pattern: str) -> BytePairTree:
    if (path, pattern) not in _trees:
        _trees[path, pattern] = BytePairTree(load_ranks(path), pattern)
    return _trees[path, pattern]


def encode_texts(df: DataFrame, path: str, pattern: str, text_col: str = "text", id_col: str = "doc_id") -> DataFrame:
    """Rows (id, token_ids array<int>)."""

    def run(texts, part):
        t = tree(path, pattern)
        return [part.column(0), pa.array([t.encode(x) for x in texts], pa.list_(pa.int32()))]

    return over_texts(df, text_col, [id_col], f"{id_col} {df.schema[id_col].dataType.simpleString()}, token_ids array<int>", run)


def decode_tokens(df: DataFrame, path: str, pattern: str, tokens_col: str = "token_ids", id_col: str = "doc_id") -> DataFrame:
    """Rows (id, decoded binary); null tokens decode to the empty string."""
    narrow = df.select(df[id_col].alias("_id"), df[tokens_col].cast("array<int>").alias("_ids"))

    def run(batches):
        t = tree(path, pattern)
        for b in batches:
            data = [t.decode(x or ()) for x in b.column(1).to_pylist()]
            yield pa.RecordBatch.from_arrays([b.column(0), pa.array(data, pa.binary())], names=[id_col, "decoded"])

    return narrow.mapInArrow(run, f"{id_col} {df.schema[id_col].dataType.simpleString()}, decoded binary")


def token_digest(df: DataFrame, path: str, pattern: str, text_col: str = "text", id_col: str = "doc_id") -> DataFrame:
    """Per row the number of tokens, the SHA-256 of the ids and of the bytes they decode to."""

    def run(texts, part):
        t = tree(path, pattern)
        n, ids, decoded = [], [], []
        collects = gc.isenabled()
        gc.disable()  # what is kept are numbers, texts and tuples of them: nothing that only the collector frees, and much that it would walk over
        try:
            for x in texts:
                written, lengths, parts = zip(*t.rows(x)) if x else ((), (), ())
                n.append(sum(lengths))
                ids.append(hashlib.sha256(",".join(written).encode()).hexdigest())
                decoded.append(hashlib.sha256(b"".join(parts)).hexdigest())
        finally:
            if collects:
                gc.enable()
        return [part.column(0), pa.array(n, pa.int64()), pa.array(ids, pa.string()), pa.array(decoded, pa.string())]

    schema = f"{id_col} {df.schema[id_col].dataType.simpleString()}, n_tokens bigint, ids_sha256 string, decoded_sha256 string"
    return over_texts(df, text_col, [id_col], schema, run)
