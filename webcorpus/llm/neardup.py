"""Near-duplicates: b-bit MinHash signatures, a multi-index Hamming join, and confirmation on full shingle sets.

A document's set holds its distinct ``words``-word shingles (64-bit hashes of the shingle's text). Equal sets collapse to one
representative. The signature has ``CHUNKS * CHUNK`` symbols of 16 bits, one MinHash each. By the pigeonhole
principle two signatures that differ in at most ``CHUNKS * (ERRORS + 1) - 1`` symbols agree, in some chunk, up to
``ERRORS`` symbols; the index therefore holds, per chunk, a key for every choice of ``ERRORS`` symbols left out, and two
such signatures are sure to share a key.

All pairs within a key are never formed. Every key's smallest document is compared with the others (stars; a sieve on the whole
signature leaves out stars that look hopeless, which only puts them off); links that the full sets confirm make components.
Documents with a key that still holds several components are the residue. Any pair of it from two components is found exactly, if its full sets are
similar enough, by an index of rare shingles: ordered by how many documents of the residue hold them, two similar sets share a shingle early enough in
both orders that the rest can still make up the overlap. A position thus bounds the sizes that a partner can have, and the join is
on the shingle and a class of sizes, one side leaving out the shingle's largest component; what the whole of a large group shares comes late in
the order of a document that doesn't belong to it. So every pair under the signature distance that is similar enough either lies in one component
or is compared. Components come from label propagation with pointer jumping over tables in the shared folder, which are
removed when the last of their readers has been written.

Defined cases: null text or a text without words has an empty set and no links; fewer words than a shingle make one
shingle of the whole sequence; rows with equal ids count as one document each for its text, with the union of links; an
empty table gives an empty result.
"""

from __future__ import annotations

import numpy as np
import pyarrow as pa
import xxhash
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from webcorpus.llm.common import BATCH_BYTES, kept, materialise, over_texts, remove, served, text_slices

CHUNKS, CHUNK, ERRORS = 8, 5, 1
SYMBOLS = CHUNKS * CHUNK
#: Largest signature distance that the index is sure to find.
MAX_DISTANCE = CHUNKS * (ERRORS + 1) - 1
#: Symbols of 8 bits that only the sieve reads. Of all ``SYMBOLS + MORE`` symbols, 24 differ on average at similarity 0.8, with a
#: standard deviation of 4.4; stars in which more than ``SIEVE`` differ are left to the index of rare shingles.
MORE, SIEVE = 80, 45
LANES = SYMBOLS // 4 + MORE // 8
#: Pairs that a head's text is sent to at once; ratio of neighbouring classes of set sizes.
BLOCK_PAIRS, SIZE_STEP = 256, 1.03

_UPPER = bytes(range(65, 91))
_LOWER = bytes(range(97, 123))
_FOLD = bytes.maketrans(_UPPER, _LOWER)


_MIX = [np.uint64(x) for x in (0xBF58476D1CE4E5B9, 0x94D049BB133111EB)]


def _mix(x: np.ndarray) -> np.ndarray:
    x = (x ^ (x >> np.uint64(30))) * _MIX[0]
    x = (x ^ (x >> np.uint64(27))) * _MIX[1]
    return x ^ (x >> np.uint64(31))


#: Bytes of text that are hashed at once.
HASH_BYTES = 1 << 19
_BASE = 0x9E3779B97F4A7C15
_LETTERS = np.random.default_rng(17).integers(0, 1 << 63, 256, dtype=np.uint64) * np.uint64(2) + np.uint64(1)
_powers: list[np.ndarray] = []
kept[__name__] = _powers.clear


def _base_powers(n: int) -> list[np.ndarray]:
    """Powers of an odd base and of its inverse, modulo 2^64."""
    if not _powers or len(_powers[0]) < n:
        size = max(n, HASH_BYTES + 4096)
        with np.errstate(over="ignore"):
            for k, b in enumerate((_BASE, pow(_BASE, -1, 1 << 64))):
                steps = np.full(size, b, np.uint64)
                steps[0] = 1
                _powers[k : k + 1] = [np.cumprod(steps, dtype=np.uint64)]
    return _powers


def _word_hashes(texts: list[bytes]) -> tuple[np.ndarray, np.ndarray]:
    """64-bit hashes of all words of the texts behind each other, and every text's number of words.

    A word's hash is its polynomial in a fixed base over random values of its bytes, mixed: a difference of two prefix
    sums, so that no word is touched by itself.
    """
    data = np.frombuffer(b" " + b" ".join(texts) + b" ", np.uint8)
    blank = (data == 32) | ((data >= 9) & (data <= 13))
    edge = np.flatnonzero(blank[1:] != blank[:-1]) + 1
    starts, ends = edge[::2], edge[1::2]
    up, down = _base_powers(len(data) + 1)
    with np.errstate(over="ignore"):
        sums = np.concatenate([np.zeros(1, np.uint64), np.cumsum(_LETTERS[data] * up[: len(data)], dtype=np.uint64)])
        hashes = _mix((sums[ends] - sums[starts]) * down[starts] + (ends - starts).astype(np.uint64))
    first = 1 + np.cumsum([0, *(len(t) + 1 for t in texts)])
    return hashes, np.diff(np.searchsorted(starts, first))


def shingle_sets(texts: list[str], words: int) -> list[np.ndarray]:
    """Per text the sorted distinct 64-bit hashes of its shingles."""
    out: list[np.ndarray] = []
    group: list[bytes] = []
    size = 0

    def flush() -> None:
        h, counts = _word_hashes(group)
        n = max(0, len(h) - words + 1)
        rolled = np.zeros(n, np.uint64)
        with np.errstate(over="ignore"):
            for j in range(words):
                rolled = _mix(rolled * np.uint64(_BASE) + h[j : j + n] + np.uint64(j + 1))
            at = 0
            for k in counts.tolist():
                if k >= words:
                    out.append(np.unique(rolled[at : at + k - words + 1]))
                elif k:
                    one = np.zeros(1, np.uint64)
                    for j in range(k):
                        one = _mix(one * np.uint64(_BASE) + h[at + j] + np.uint64(j + 1))
                    out.append(_mix(one ^ np.uint64(k)))
                else:
                    out.append(np.zeros(0, np.uint64))
                at += k

    for text in texts:
        raw = text.encode("utf-8", "surrogatepass").translate(_FOLD)
        if group and size + len(raw) > HASH_BYTES:
            flush()
            group, size = [], 0
        group.append(raw)
        size += len(raw)
    if group:
        flush()
    return out


def shingle_set(text: str, words: int) -> np.ndarray:
    return shingle_sets([text], words)[0]


def _permutations(seed: int = 5) -> tuple[np.ndarray, np.ndarray]:
    r = np.random.default_rng(seed)
    n = SYMBOLS + MORE
    return r.integers(1, 1 << 32, n, dtype=np.uint64).astype(np.uint32) | np.uint32(1), r.integers(0, 1 << 32, n, dtype=np.uint64).astype(np.uint32)


_A, _B = _permutations()


def signature(hashes: np.ndarray) -> np.ndarray:
    """Bytes of one MinHash signature: ``SYMBOLS`` symbols of 16 bits, then ``MORE`` of 8."""
    low, high = (hashes & np.uint64(0xFFFFFFFF)).astype(np.uint32), (hashes >> np.uint64(32)).astype(np.uint32)
    best = np.full(SYMBOLS + MORE, 0xFFFFFFFF, np.uint32)
    for at in range(0, len(low), 1024):
        x = low[None, at : at + 1024] * _A[:, None]
        x ^= (high[None, at : at + 1024] + _B[:, None])
        x *= np.uint32(0x85EBCA6B)
        x ^= x >> np.uint32(15)
        x *= np.uint32(0xC2B2AE35)
        np.minimum(best, x.min(axis=1), out=best)
    best ^= best >> np.uint32(16)
    best *= np.uint32(0x7FEB352D)  # the smallest values have like high bits
    return np.concatenate([(best[:SYMBOLS] >> np.uint32(16)).astype(np.uint16).view(np.uint8), (best[SYMBOLS:] >> np.uint32(24)).astype(np.uint8)])


def index_keys(sig: np.ndarray) -> np.ndarray:
    """Keys of signatures (n, bytes): (n, CHUNKS * CHUNK) 64-bit values, one per chunk and left-out symbol."""
    parts = np.ascontiguousarray(sig[:, : 2 * SYMBOLS]).view(np.uint16).reshape(len(sig), CHUNKS, CHUNK).astype(np.uint64)
    out = np.empty((len(sig), CHUNKS, CHUNK), np.uint64)
    with np.errstate(over="ignore"):
        for left_out in range(CHUNK):
            acc = np.arange(CHUNKS, dtype=np.uint64)[None, :] * np.uint64(CHUNK) + np.uint64(left_out + 1)
            acc = np.repeat(acc, len(sig), axis=0)
            for j in range(CHUNK):
                if j != left_out:
                    acc = _mix(acc * np.uint64(0x9E3779B97F4A7C15) + parts[:, :, j])
            out[:, :, left_out] = acc
    return out.reshape(len(sig), -1).view(np.int64)


def signatures(df: DataFrame, text_col: str, id_col: str, words: int) -> DataFrame:
    """Rows (_id, _n, _set, _l0, _l1, ...): size and hash of the set, and the signature in lanes of 64 bits."""
    lanes = LANES

    def run(texts, part):
        sets = shingle_sets(texts, words)
        sigs = np.stack([signature(s) for s in sets]) if sets else np.zeros((0, 8 * LANES), np.uint8)
        lane = sigs.view(np.int64)
        keys = [xxhash.xxh3_128_digest(s.tobytes()) for s in sets]
        return [part.column(0), pa.array([len(s) for s in sets], pa.int64()), pa.array(keys, pa.binary()), *(pa.array(lane[:, i]) for i in range(lanes))]

    id_type = df.schema[id_col].dataType.simpleString()
    schema = f"_id {id_type}, _n bigint, _set binary, " + ", ".join(f"_l{i} bigint" for i in range(lanes))
    return over_texts(df, text_col, [id_col], schema, run)


def _keys_of(reps: DataFrame) -> DataFrame:
    """Rows (_key, _doc): the multi-index of the representatives."""
    lanes = SYMBOLS // 4
    id_type = reps.schema["_doc"].dataType.simpleString()

    def run(batches):
        for b in batches:
            sig = np.stack([b.column(1 + i).to_numpy() for i in range(lanes)], axis=1)
            keys = index_keys(np.ascontiguousarray(sig).view(np.uint8))
            rows = np.repeat(np.arange(b.num_rows), keys.shape[1])
            yield pa.RecordBatch.from_arrays([pa.array(keys.ravel()), b.column(0).take(pa.array(rows))], names=["_key", "_doc"])

    return reps.select("_doc", *(f"_l{i}" for i in range(lanes))).mapInArrow(served(run), f"_key bigint, _doc {id_type}")


def _distance(a: str, b: str):
    """Symbols in which two signatures differ, from their lanes, inside generated code."""
    total = F.lit(0)
    for i in range(LANES):
        x = F.col(f"{a}._l{i}").bitwiseXOR(F.col(f"{b}._l{i}"))
        wide = i < SYMBOLS // 4
        for shift in (8, 4, 2, 1)[not wide :]:
            x = x.bitwiseOR(F.shiftrightunsigned(x, shift))
        total = total + F.bit_count(x.bitwiseAND(F.lit(0x0001000100010001 if wide else 0x0101010101010101)))
    return total


def _close(a: str, b: str, percent: int):
    """Necessary for the similarity: sizes, then the sieve on the signatures."""
    small, large = F.least(f"{a}._n", f"{b}._n"), F.greatest(f"{a}._n", f"{b}._n")
    return (small * 100 >= large * percent) & (_distance(a, b) <= SIEVE)


def candidate_texts(docs: DataFrame, candidates: DataFrame, text_col: str, id_col: str) -> DataFrame:
    """Rows (_id, _text) of the documents that share a key with another one, written once for both confirmations.

    The joins name their strategy: it must not change with the size of the input.
    """
    texts = docs.select(F.col(id_col).alias("_id"), F.col(text_col).cast("string").alias("_text")).where("_id is not null and _text is not null")
    return materialise(texts.join(candidates.hint("merge"), "_id", "left_semi"), "texts")


def confirm(pairs: DataFrame, texts: DataFrame, words: int, percent: int) -> DataFrame:
    """The pairs (_a, _b) whose full sets are similar enough.

    The pairs of an ``_a`` are dealt over blocks of about ``BLOCK_PAIRS``; its text goes to each block once and comes first there.
    """
    many = pairs.groupBy("_a").agg(F.count("*").alias("_c")).where(F.col("_c") > BLOCK_PAIRS)
    block = F.pmod(F.xxhash64("_b"), F.ceil(F.coalesce("_c", F.lit(1)) / BLOCK_PAIRS)).cast("int")
    dealt = pairs.hint("merge").join(many, "_a", "left").select("_a", block.alias("_block"), "_b")
    first = texts.select(F.col("_id").alias("_a"), "_text")
    second = texts.select(F.col("_id").alias("_b"), "_text")
    id_type = pairs.schema["_a"].dataType.simpleString()
    heads = dealt.select("_a", "_block").distinct().hint("merge").join(first, "_a").select("_a", "_block", F.lit(None).cast(id_type).alias("_b"), "_text")
    tails = dealt.hint("merge").join(second, "_b").select("_a", "_block", "_b", "_text")
    rows = heads.unionByName(tails).repartition("_a", "_block").sortWithinPartitions("_a", "_block", F.asc_nulls_first("_b"))

    def run(batches):
        head = np.zeros(0, np.uint64)
        for batch in batches:
            for part in text_slices(batch, 3, BATCH_BYTES // 4):
                a, b = part.column(0).to_pylist(), part.column(2).to_pylist()
                left, right = [], []
                for x, y, own in zip(a, b, shingle_sets(part.column(3).to_pylist(), words)):
                    if y is None:
                        head = own
                        continue
                    shared = len(np.intersect1d(head, own, assume_unique=True))
                    if 100 * shared >= percent * (len(head) + len(own) - shared):
                        left.append(x)
                        right.append(y)
                kind = part.schema.field(0).type
                yield pa.RecordBatch.from_arrays([pa.array(left, kind), pa.array(right, kind)], names=["_a", "_b"])

    return rows.mapInArrow(served(run), f"_a {id_type}, _b {id_type}")


def tokens_of(texts: DataFrame, words: int) -> DataFrame:
    """Rows (_doc, _n, _h): every shingle of the texts (_id, _text), with the size of its set."""
    id_type = texts.schema["_id"].dataType.simpleString()

    def run(batches):
        for batch in batches:
            for part in text_slices(batch, 1, BATCH_BYTES // 4):
                sets = shingle_sets(part.column(1).to_pylist(), words)
                sizes = np.array([len(s) for s in sets])
                rows = np.repeat(np.arange(len(sets)), sizes)
                hashes = np.concatenate(sets).view(np.int64)
                yield pa.RecordBatch.from_arrays([part.column(0).take(pa.array(rows)), pa.array(sizes[rows]), pa.array(hashes)], names=["_doc", "_n", "_h"])

    return texts.select("_id", "_text").mapInArrow(served(run), f"_doc {id_type}, _n bigint, _h bigint")


def residual_pairs(residue: DataFrame, tokens: DataFrame, percent: int) -> DataFrame:
    """Pairs (_a, _b), _a < _b, of the residue (_doc, _comp) that lie in two components and can be similar enough; none that is gets lost.

    Sets of n and m shingles with overlap I are similar enough if (100 + percent) * I >= percent * (n + m). If their first common
    shingle stands at place i of the one, I is at most n - i + 1; this bounds m from above, as percent * n / 100 does from below.
    """
    held = tokens.groupBy("_h").agg(F.count("*").alias("_df")).where("_df > 1")
    shared = tokens.hint("merge").join(held, "_h")
    of_doc = Window.partitionBy("_doc")
    rank = F.row_number().over(of_doc.orderBy("_df", "_h"))
    # shingles of one document alone come first and join nothing: they only push the others back
    left = F.count("*").over(of_doc) - rank + 1
    early = shared.withColumn("_left", left).where(F.col("_left") * 100 >= F.col("_n") * percent)
    early = early.hint("merge").join(residue, "_doc").select("_h", "_doc", "_comp", "_n", "_left")
    early = materialise(early, "early")
    per = early.groupBy("_h", "_comp").agg(F.count("*").alias("_c"))
    mixed = per.groupBy("_h").agg(F.count("*").alias("_k"), F.max_by("_comp", F.struct("_c", "_comp")).alias("_main")).where("_k > 1").select("_h", "_main")
    early = materialise(early.hint("merge").join(mixed, "_h"), "early")

    def size_class(n):
        return F.floor(F.log(n) / float(np.log(SIZE_STEP))).cast("int")

    least = F.ceil(F.col("_n") * percent / 100)
    most = F.floor(F.col("_left") * (100 + percent) / percent) - F.col("_n")
    aside = early.where("_comp <> _main").withColumn("_class", F.explode(F.sequence(size_class(least), size_class(F.greatest(most, least)))))
    x, y = aside.alias("x"), early.withColumn("_class", size_class(F.col("_n"))).alias("y")
    # pairs between two side components are met from both sides; only one of them is kept
    apart = (F.col("x._comp") < F.col("y._comp")) | (F.col("y._comp") == F.col("y._main"))
    room = F.least("x._left", "y._left") * (100 + percent) >= (F.col("x._n") + F.col("y._n")) * percent
    met = x.hint("merge").join(y, (F.col("x._h") == F.col("y._h")) & (F.col("x._class") == F.col("y._class")) & (F.col("x._comp") != F.col("y._comp")) & apart & room)
    return met.select(F.least("x._doc", "y._doc").alias("_a"), F.greatest("x._doc", "y._doc").alias("_b")).distinct()


def components(edges: DataFrame) -> DataFrame:
    """Rows (_doc, _comp) for every end of an edge: the smallest document that it reaches."""
    both = materialise(edges.select("_a", "_b").union(edges.select(F.col("_b").alias("_a"), F.col("_a").alias("_b"))).where("_a <> _b").distinct(), "edges")
    labels = materialise(both.groupBy(F.col("_a").alias("_doc")).agg(F.least(F.min("_b"), F.min("_a")).alias("_comp")), "labels")
    while True:
        near = both.join(labels.select(F.col("_doc").alias("_b"), "_comp"), "_b").groupBy(F.col("_a").alias("_doc")).agg(F.min("_comp").alias("_m"))
        new = labels.join(near, "_doc").select("_doc", F.least("_comp", "_m").alias("_comp"))
        jump = labels.select(F.col("_doc").alias("_comp"), F.col("_comp").alias("_next"))
        new = new.join(jump, "_comp", "left").select("_doc", F.least("_comp", F.coalesce("_next", "_comp")).alias("_comp"))
        new = materialise(new, "labels")
        before, after = (t.agg(F.sum(F.col("_comp").cast("decimal(38,0)"))).head()[0] for t in (labels, new))
        remove(labels)
        labels = new
        if before == after:
            remove(both)
            return labels


def near_duplicates(df: DataFrame, text_col: str = "text", id_col: str = "doc_id", words: int = 5, percent: int = 80) -> DataFrame:
    """Rows (id, n_shingles, component_id, kept), one per input row; ids are integers."""
    sigs = materialise(signatures(df, text_col, id_col, words), "signatures")
    lanes = [f"_l{i}" for i in range(LANES)]
    full = sigs.where("_n > 0 and _id is not null")
    # a set's rows differ in nothing but the id: the signature of any is the signature of all
    reps = full.groupBy("_set").agg(F.min("_id").alias("_doc"), F.count("*").alias("_c"), F.first("_n").alias("_n"), *(F.first(x).alias(x) for x in lanes))
    reps = materialise(reps, "reps")
    index = _keys_of(reps)
    heads = index.groupBy("_key").agg(F.min("_doc").alias("_head"), F.count("*").alias("_c")).where("_c > 1").select("_key", "_head")
    index = materialise(index.join(heads, "_key"), "index")  # only documents that share a key
    star = index.where("_doc <> _head").select(F.col("_head").alias("_a"), F.col("_doc").alias("_b")).distinct()
    star = star.join(reps.alias("x"), F.col("_a") == F.col("x._doc")).join(reps.alias("y"), F.col("_b") == F.col("y._doc")).where(_close("x", "y", percent)).select("_a", "_b")
    star = materialise(star, "stars")
    texts = candidate_texts(df, index.select(F.col("_doc").alias("_id")).distinct(), text_col, id_col)
    links = materialise(confirm(star, texts, words, percent), "links")
    remove(star)
    comps = components(links)
    placed = materialise(index.select("_key", "_doc").join(comps, "_doc", "left").select("_key", "_doc", F.coalesce("_comp", "_doc").alias("_comp")), "placed")
    remove(index)
    per = placed.groupBy("_key", "_comp").agg(F.count("*").alias("_c"))
    mixed = per.groupBy("_key").agg(F.count("*").alias("_k")).where("_k > 1").select("_key")
    residue = materialise(placed.join(mixed, "_key").select("_doc", "_comp").distinct(), "residue")
    remove(placed)
    tokens = materialise(tokens_of(texts.hint("merge").join(residue.select(F.col("_doc").alias("_id")), "_id", "left_semi"), words), "tokens")
    rest = materialise(residual_pairs(residue, tokens, percent), "rest")
    remove(tokens, residue)
    more = materialise(confirm(rest, texts, words, percent), "more")
    remove(rest, texts)
    if more.head(1):
        remove(comps)
        comps = components(links.union(more))
    remove(links, more)
    id_type = df.schema[id_col].dataType.simpleString()
    # a set of one row is its own representative, so that only copies and linked sets are looked up
    member = reps.select("_set", "_doc", "_c").join(comps, "_doc", "left").where("_c > 1 or _comp is not null").select("_set", F.coalesce("_comp", "_doc").alias("_comp"))
    out = sigs.select("_id", "_n", "_set").join(member, "_set", "left")
    comp = F.when(F.col("_n") > 0, F.coalesce("_comp", "_id")).otherwise(F.col("_id")).cast(id_type)
    out = out.select(F.col("_id").alias(id_col), F.col("_n").alias("n_shingles"), comp.alias("component_id"))
    return out.withColumn("kept", F.coalesce(F.col(id_col) == F.col("component_id"), F.lit(True)))


def keep_one_each(df: DataFrame, text_col: str = "text", id_col: str = "doc_id", words: int = 5, percent: int = 80) -> DataFrame:
    """The rows of ``df`` that lead their group, with all their columns, whatever they are called.

    Rows without an id or without words stay; rows with one id stay or go together; an empty table stays empty.
    """
    lost = near_duplicates(df, text_col, id_col, words, percent).where(~F.col("kept")).select(F.col(id_col).alias("_lost")).distinct()
    return df.join(lost, df[id_col] == lost["_lost"], "left_anti")
