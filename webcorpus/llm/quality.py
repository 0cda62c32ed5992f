"""Quality classifier: a byte-level convolutional network in numpy.

The text's UTF-8 bytes meet ``FILTERS`` learned filters of ``WIDTH`` bytes at every ``STRIDE``-th byte (a filter is a
table of one weight per offset and byte value, which is an embedding and a convolution folded into one). Chunks of
``CHUNK`` positions overlap and cover the whole document; each filter is max-pooled inside each chunk and rectified; the mean and
the maximum over the chunks feed one logistic unit. Filters can't tell that two words are equal, so the share of a chunk's
positions whose four bytes stood at most ``LAGS`` bytes before as well joins them as two more inputs. Training is Adam on the log loss, with the gradient of the
pooling going to the winning positions only.

The fit uses a bounded sample of labelled rows (``max_docs`` rows; of texts beyond ``max_bytes``, pieces spread
evenly from the start to the end, of ``max_bytes`` together); scoring reads whole texts. Defined cases: null or empty text is scored as an empty document (padding only); equal texts
have equal scores; without labelled rows every score is 0.5; without both classes it is the only class's rate.
"""

from __future__ import annotations

from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from webcorpus.llm.common import crc32_of_id, over_texts, served, text_slices

FILTERS, WIDTH, STRIDE, CHUNK, HOP = 16, 16, 1, 512, 448
LAGS, REPEAT_SCALE = 32, 4.0
#: Pieces, evenly spread over the text, that stand for a long text in the fit.
TRAIN_PIECES = 8
#: Bytes that are convolved at once, so that the responses stay in the processor's cache.
BLOCK_BYTES = 1 << 16


@dataclass
class ByteConvNet:
    tables: np.ndarray  # (WIDTH, 256, FILTERS)
    weights: np.ndarray  # (2 * FILTERS + 2,)
    bias: float

    @staticmethod
    def lay_out(texts: list[bytes]) -> tuple[np.ndarray, np.ndarray]:
        """Texts behind each other, padded to whole strides, and each one's number of positions."""
        sizes = np.array([max(WIDTH, -(-len(t) // STRIDE) * STRIDE) for t in texts])
        data = np.zeros(int(sizes.sum()) + WIDTH, np.uint8)
        at = 0
        for t, n in zip(texts, sizes.tolist()):
            data[at : at + len(t)] = np.frombuffer(t, np.uint8)
            at += n
        return data, sizes // STRIDE

    @staticmethod
    def chunk_bounds(positions: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """(start, end) of every chunk, and the first chunk of every text. A text's last position reads padding or its
        own tail only."""
        bounds, firsts, at = [], [], 0
        for n in positions.tolist():
            firsts.append(len(bounds))
            usable = n - (WIDTH // STRIDE - 1)
            starts = range(0, max(1, usable - (CHUNK - HOP)), HOP)
            bounds += [(at + s, at + min(s + CHUNK, usable)) for s in starts]
            at += n
        return np.array(bounds, np.int64), np.array(firsts, np.int64)

    def respond(self, data: np.ndarray, n: int) -> np.ndarray:
        """Responses of all filters at every position; bytes are looked up in pairs, of which a block holds few."""
        pair = data[:-1].astype(np.int64) * 256 + data[1:]
        seen = np.flatnonzero(np.bincount(pair, minlength=1 << 16))
        number = np.zeros(1 << 16, np.int64)
        number[seen] = np.arange(len(seen))
        code = number[pair]
        first, second = seen >> 8, seen & 255
        out = np.zeros((n, self.tables.shape[2]), np.float32)
        part = np.empty_like(out)
        for j in range(0, WIDTH, 2):
            np.take(self.tables[j][first] + self.tables[j + 1][second], code[j : j + n * STRIDE : STRIDE], axis=0, out=part, mode="clip")
            out += part
        return out

    @staticmethod
    def repeats(data: np.ndarray, positions: np.ndarray) -> np.ndarray:
        """Per position 1 if its four bytes also start 1 to ``LAGS`` bytes before, in the same text; one 0 behind the last."""
        n = int(positions.sum()) * STRIDE
        sizes = positions * STRIDE
        inside = (np.arange(n) - np.repeat(np.cumsum(sizes) - sizes, sizes)).astype(np.int32)
        four = data[: n + 3].astype(np.uint32)
        four = four[:n] | four[1 : n + 1] << 8 | four[2 : n + 2] << 16 | four[3 : n + 3] << 24
        found = np.zeros(n, bool)
        for lag in range(1, min(LAGS, n - 1) + 1):
            found[lag:] |= (four[lag:] == four[:-lag]) & (inside[lag:] >= lag)
        return np.append(found[::STRIDE], False).astype(np.float32)

    def pool(self, texts: list[bytes]) -> tuple[np.ndarray, np.ndarray, tuple]:
        data, positions = self.lay_out(texts)
        bounds, firsts = self.chunk_bounds(positions)
        n = int(positions.sum())
        responses = np.vstack([self.respond(data, n), np.zeros((1, self.tables.shape[2]), np.float32)])
        best = np.maximum.reduceat(responses, bounds.ravel(), axis=0)[::2]
        active = np.maximum(best, 0)
        counts = np.diff(np.append(firsts, len(bounds)))
        mean = np.add.reduceat(active, firsts, axis=0) / counts[:, None]
        top = np.maximum.reduceat(active, firsts, axis=0)
        share = np.add.reduceat(self.repeats(data, positions), bounds.ravel())[::2] / (bounds[:, 1] - bounds[:, 0]) * np.float32(REPEAT_SCALE)
        again = np.stack([np.add.reduceat(share, firsts) / counts, np.maximum.reduceat(share, firsts)], axis=1)
        return np.hstack([mean, top, again.astype(np.float32)]), counts, (data, responses, bounds, best, active, firsts)

    def scores(self, texts: list[bytes]) -> np.ndarray:
        out, group, size = [], [], 0
        for t in [*texts, None]:
            if group and (t is None or size + len(t) > BLOCK_BYTES):
                out.append(1 / (1 + np.exp(-(self.pool(group)[0] @ self.weights + self.bias).astype(np.float64))))
                group, size = [], 0
            if t is not None:
                group.append(t)
                size += len(t)
        return np.concatenate(out) if out else np.zeros(0)


def fit(texts: list[bytes], labels: np.ndarray, steps: int = 800, batch: int = 32, rate: float = 0.01, seed: int = 7) -> ByteConvNet:
    """Whole epochs of mini-batches, at least ``steps`` in all, so that small samples are seen more often."""
    rng = np.random.default_rng(seed)
    net = ByteConvNet(rng.normal(0, 0.15, (WIDTH, 256, FILTERS)).astype(np.float32), rng.normal(0, 0.1, 2 * FILTERS + 2).astype(np.float32), 0.0)
    if len(labels) == 0 or labels.min() == labels.max():
        rate_of = 0.5 if len(labels) == 0 else float(np.clip(labels.mean(), 0.001, 0.999))
        return ByteConvNet(net.tables * 0, net.weights * 0, float(np.log(rate_of / (1 - rate_of))))
    params = [net.tables, net.weights, np.zeros(1, np.float32)]
    moments = [(np.zeros_like(p), np.zeros_like(p)) for p in params]
    order, step = np.arange(len(texts)), 0
    per_epoch = -(-len(texts) // batch)
    epochs = -(-steps // per_epoch)
    total = epochs * per_epoch
    for _ in range(epochs):
        rng.shuffle(order)
        for at in range(0, len(order), batch):
            some = order[at : at + batch]
            net.bias = float(params[2][0])
            z, counts, (data, responses, bounds, best, active, firsts) = net.pool([texts[i] for i in some])
            p = 1 / (1 + np.exp(-(z @ net.weights + net.bias)))
            err = ((p - labels[some]) / len(some)).astype(np.float32)
            dz = err[:, None] * net.weights[None, :]
            owner = np.repeat(np.arange(len(some)), counts)
            top = z[:, FILTERS : 2 * FILTERS][owner]
            d_active = (dz[:, :FILTERS] / counts[:, None])[owner] + dz[:, FILTERS : 2 * FILTERS][owner] * (active == top)
            d_best = d_active * (best > 0)
            wins = np.array([a + responses[a:b].argmax(axis=0) for a, b in bounds.tolist()])
            cell = data[wins[:, :, None] * STRIDE + np.arange(WIDTH)] + 256 * np.arange(WIDTH)
            cell = cell * FILTERS + np.arange(FILTERS)[:, None]
            grad = np.bincount(cell.ravel(), np.repeat(d_best.ravel(), WIDTH), net.tables.size).reshape(net.tables.shape).astype(np.float32)
            grads = [grad + 1e-5 * net.tables, z.T @ err + 1e-4 * net.weights, np.array([err.sum()], np.float32)]
            step += 1
            lr = rate * (1 - 0.9 * step / total)
            for q, g, (m, v) in zip(params, grads, moments):
                m += 0.1 * (g - m)
                v += 0.01 * (g * g - v)
                q -= lr * (m / (1 - 0.9**step)) / (np.sqrt(v / (1 - 0.99**step)) + 1e-7)
    net.bias = float(params[2][0])
    return net


def spread(text, max_chars: int) -> F.Column:
    """A short text whole; of a longer one ``TRAIN_PIECES`` pieces from its start to its end, on lines of their own."""
    piece = max_chars // TRAIN_PIECES - 1
    at = [(F.floor((F.length(text) - piece) * k / (TRAIN_PIECES - 1)) + 1).cast("int") for k in range(TRAIN_PIECES)]
    return F.when(F.length(text) <= max_chars, text).otherwise(F.concat_ws("\n", *[F.substring(text, p, F.lit(piece)) for p in at]))


def training_sample(docs: DataFrame, labels: DataFrame, max_docs: int, max_bytes: int, text_col: str, id_col: str) -> tuple[list[bytes], np.ndarray]:
    """A bounded sample of labelled rows outside the held-out fold, by hash order of the id."""
    marks = labels.select(F.col(id_col).alias("_id"), F.col("quality").alias("_q")).where(F.col("_q").isin(0, 1) & (crc32_of_id(F.col(id_col)) % 5 != 0))
    chosen = marks.groupBy("_id").agg(F.min("_q").alias("_q")).orderBy(F.xxhash64("_id"), "_id").limit(max_docs)
    # the sample holds at most max_docs small rows: a proven bound
    rows = docs.select(F.col(id_col).alias("_id"), F.col(text_col).alias("_t")).join(F.broadcast(chosen), "_id")
    # the ids in the sample may have several rows: one text for each, still bounded
    rows = rows.groupBy("_id", "_q").agg(F.min(spread(F.coalesce("_t", F.lit("")), max_bytes)).alias("_t")).toPandas().sort_values("_id")
    return [t.encode("utf-8", "surrogatepass") for t in rows["_t"]], rows["_q"].to_numpy(np.float32)


_fitted: dict[tuple, ByteConvNet] = {}


def train_quality(docs: DataFrame, labels: DataFrame, max_docs: int = 4000, max_bytes: int = 8192, text_col: str = "text", id_col: str = "doc_id", **how) -> ByteConvNet:
    return fit(*training_sample(docs, labels, max_docs, max_bytes, text_col, id_col), **how)


def score_quality(df: DataFrame, net: ByteConvNet, text_col: str = "text", id_col: str = "doc_id") -> DataFrame:
    """Rows (id, score) for whole texts."""

    def run(texts, part):
        return [part.column(0), pa.array(net.scores([t.encode("utf-8", "surrogatepass") for t in texts]), pa.float64())]

    return over_texts(df, text_col, [id_col], f"{id_col} {df.schema[id_col].dataType.simpleString()}, score double", run)


def keep_good(df: DataFrame, net: ByteConvNet, threshold: float = 0.3, text_col: str = "text") -> DataFrame:
    """The rows whose text scores at least ``threshold``, with all their columns, whatever they are called.

    Null reads as empty; repeated rows stay or go together; an empty table stays empty.
    """
    at = df.columns.index(text_col)

    def run(batches):
        for batch in batches:
            for part in text_slices(batch, at):
                score = net.scores([(t or "").encode("utf-8", "surrogatepass") for t in part.column(at).to_pylist()])
                yield part.filter(pa.array(score >= threshold))

    return df.mapInArrow(served(run), df.schema)
