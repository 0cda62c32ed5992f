"""Language identification of mixed text: script ranges, word scores, and a Viterbi path with a switching penalty.

Every word gets a score per language: the sum of the log-probabilities of its character trigrams (with word ends)
under each language's smoothed counts. The script of its letters, found by code point ranges, leaves only the
languages that were seen in that script; the others pay ``OTHER_SCRIPT``. The best path of labels over a document's
words, where every change of label costs ``SWITCH``, gives spans of one language each; the document's language is the
label that covers most letters, its score that label's share of all letters.

Words are runs between white space. A run whose letters change their script, or that is longer than ``PIECE`` characters, is
cut there into consecutive pieces, which enter the path like words, so that every character is scored. Spans count whole
runs: a run belongs to the label of most of its letters.

Word scores are kept in a bounded cache per worker; many documents walk their paths together.

Defined cases: null text, or text without a letter, is ``und`` with score 0; letters of a script that no training text used
leave every language possible; ties go to the language that sorts first; a model without languages calls all ``und``.
"""

from __future__ import annotations

import re
from bisect import bisect_right
from collections import Counter

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from webcorpus.llm.common import crc32_of_id, over_texts, served, text_slices

SWITCH, OTHER_SCRIPT, SMOOTH, MIN_SHARE, CACHE_ENTRIES = 12.0, 30.0, 0.5, 0.01, 150_000
#: Text bytes whose words lie in memory as strings at once.
SLICE_BYTES = 1 << 20
#: Longest piece of a run in characters; every one of them is scored.
PIECE = 60
#: Words per block of a path, and scores that blocks walk with at once.
BLOCK_WORDS, WALK_CELLS = 64, 1 << 20
_DIGIT = re.compile(r"\d")
_EDGES = re.compile(r"^[\W\d_]+|[\W\d_]+$")
# First code points of ranges and the script that starts there ("" ends a range).
_RANGES = (
    (0x41, "Latin"), (0x250, "Latin"), (0x370, "Greek"), (0x400, "Cyrillic"), (0x530, "Armenian"), (0x590, "Hebrew"), (0x600, "Arabic"),
    (0x700, ""), (0x900, "Devanagari"), (0x980, "Bengali"), (0xA00, "Gurmukhi"), (0xA80, "Gujarati"), (0xB00, ""), (0xB80, "Tamil"),
    (0xC00, "Telugu"), (0xC80, "Kannada"), (0xD00, "Malayalam"), (0xD80, ""), (0xE00, "Thai"), (0xE80, "Lao"), (0xF00, ""),
    (0x10A0, "Georgian"), (0x1100, "Hangul"), (0x1200, "Ethiopic"), (0x1380, ""), (0x1E00, "Latin"), (0x1F00, "Greek"), (0x2000, ""),
    (0x3040, "Kana"), (0x3100, ""), (0x3130, "Hangul"), (0x3190, ""), (0x3400, "Han"), (0xA000, ""), (0xAC00, "Hangul"), (0xD7B0, ""),
    (0xFB1D, "Hebrew"), (0xFB50, "Arabic"), (0xFE00, ""), (0xFF21, "Latin"), (0xFF66, "Kana"), (0xFFA0, ""), (0x20000, "Han"), (0x33480, ""),
)
_STARTS = [a for a, _ in _RANGES]


def script_of(letter: str) -> str:
    at = bisect_right(_STARTS, ord(letter)) - 1
    return _RANGES[at][1] if at >= 0 else ""


def core(word: str) -> str:
    """A word without digits and marks at its ends, in lower case; empty if it holds no letter."""
    found = _EDGES.sub("", word).lower()
    return found if any(map(str.isalpha, found)) else ""


# Scripts that are written together in one language count as one when runs are cut.
_ONE = {"Kana": "Han"}
_OF_SCRIPT = re.compile("|".join(f"(?P<s{i}>[{''.join(f'{chr(a)}-{chr(b - 1)}' for (a, x), (b, _) in zip(_RANGES, _RANGES[1:]) if x and _ONE.get(x, x) == name)}]+)" for i, name in enumerate(sorted({_ONE.get(x, x) for _, x in _RANGES if x}))))


def pieces(run: str) -> list[str]:
    """A run between white space, cut where the script of its letters changes and after every ``PIECE`` characters."""
    if run.isascii() and len(run) <= PIECE:
        return [run]
    cuts, last = [0], None
    if not run.isascii():
        for m in _OF_SCRIPT.finditer(run):
            if m.lastgroup != last and any(c.isalpha() for c in m[0]):
                if last is not None:
                    cuts.append(m.start())
                last = m.lastgroup
    return [run[i : min(i + PIECE, b)] for a, b in zip(cuts, [*cuts[1:], len(run)]) for i in range(a, b, PIECE)]


def grams(word: str) -> list[str]:
    w = f" {word} "
    return [w[i : i + 3] for i in range(len(w) - 2)]


class LanguageModel:
    def __init__(self, langs: list[str], table: dict[str, int], logp: np.ndarray, scripts: dict[str, list[bool]]):
        self.langs, self.table, self.logp, self.scripts = langs, table, logp, scripts

    # Caches stay out of pickles.
    def __getstate__(self):
        return {k: v for k, v in self.__dict__.items() if not k.startswith("_c")}

    def word_scores(self, words: list[str]) -> tuple[np.ndarray, np.ndarray]:
        """Scores per language, and which words the model explains: letters of a script, and half of the trigrams, seen in training."""
        n = len(self.langs)
        known = np.zeros(len(words), bool)
        out = np.zeros((len(words), n), np.float32)
        index, owner, unknown = [], [], len(self.logp) - 1
        get = self.table.get
        for i, word in enumerate(words):
            if word:
                found = [get(g, unknown) for g in grams(word)]
                known[i] = 2 * found.count(unknown) <= len(found)
                index += found
                owner.append((i, len(found)))
        if index:
            rows = self.logp[np.array(index)]
            at = np.cumsum([0, *(k for _, k in owner[:-1])])
            out[[i for i, _ in owner]] = np.add.reduceat(rows, at, axis=0)
        for i, word in enumerate(words):
            if word and not word.isascii():
                allowed = self.scripts.get(script_of(next((c for c in word if c.isalpha()), " ")))
                known[i] &= allowed is not None
                if allowed and not all(allowed):
                    out[i] -= np.where(allowed, 0, OTHER_SCRIPT).astype(np.float32)
            elif word and not all(self.scripts.get("Latin") or [True]):
                out[i] -= np.where(self.scripts["Latin"], 0, OTHER_SCRIPT).astype(np.float32)
        return out, known

    def paths(self, flat: np.ndarray, lengths: np.ndarray) -> np.ndarray:
        """Best labels of documents behind each other (``flat``: words x languages), by blocks of words.

        Blocks walk at once, once from every label they could be entered with; their best scores from label to label are
        then chained per document, and every block walks again from the label it is entered with and is traced back.
        """
        n, size = len(self.langs), BLOCK_WORDS
        blocks = -(-lengths // size)
        total = int(blocks.sum())
        if not total:
            return np.zeros(0, np.int16)
        first_block = np.cumsum(blocks) - blocks
        doc = np.repeat(np.arange(len(lengths)), lengths)
        inside = np.arange(len(flat)) - np.repeat(np.cumsum(lengths) - lengths, lengths)
        step, block = inside % size, first_block[doc] + inside // size
        at = np.searchsorted(block, np.arange(total + 1))  # first word of every block
        through = np.empty((total, n, n), np.float32)  # block, label after, label before
        many = max(1, WALK_CELLS // (size * n * n))
        for lo in range(0, total, many):
            hi = min(total, lo + many)
            emit = np.zeros((size, hi - lo, n), np.float32)
            some = slice(at[lo], at[hi])
            emit[step[some], block[some] - lo] = flat[some]
            state = np.full((n, hi - lo, n), -1e9, np.float32)  # label now, block, label before the block
            for k in range(n):
                state[k, :, k] = 0
            for t in range(size):
                top = state.max(axis=0) - SWITCH
                for k in range(n):
                    np.maximum(state[k], top, out=state[k])
                    state[k] += emit[t, :, k, None]
            through[lo:hi] = state.transpose(1, 0, 2)
        order = np.argsort(-blocks, kind="stable")
        value = np.zeros((len(order), n), np.float32)
        source = np.zeros((total, n), np.int16)
        for s in range(int(blocks.max())):
            live = order[: int((blocks > s).sum())]
            b = first_block[live] + s
            reached = value[: len(live), None, :] + through[b]
            source[b] = reached.argmax(axis=2)
            value[: len(live)] = reached.max(axis=2)
        enter, leave = np.zeros(total, np.int16), np.zeros(total, np.int16)
        now = value.argmax(axis=1).astype(np.int16)
        for s in range(int(blocks.max()) - 1, -1, -1):
            count = int((blocks > s).sum())
            b = first_block[order[:count]] + s
            leave[b] = now[:count]
            now[:count] = enter[b] = source[b, now[:count]]
        out = np.empty(len(flat), np.int16)
        own = np.arange(n, dtype=np.int16)[None, :]
        many = max(1, WALK_CELLS // (size * n))
        for lo in range(0, total, many):
            hi = min(total, lo + many)
            emit = np.zeros((size, hi - lo, n), np.float32)
            some = slice(at[lo], at[hi])
            emit[step[some], block[some] - lo] = flat[some]
            came = np.empty((size, hi - lo, n), np.int16)
            every = np.arange(hi - lo)
            state = np.full((hi - lo, n), -1e9, np.float32)
            state[every, enter[lo:hi]] = 0
            for t in range(size):
                best = state.argmax(axis=1).astype(np.int16)
                floor = state[every, best][:, None] - SWITCH
                came[t] = np.where(state >= floor, own, best[:, None])
                state = np.maximum(state, floor) + emit[t]
            label, walk = np.empty((size, hi - lo), np.int16), leave[lo:hi]
            for t in range(size - 1, -1, -1):
                label[t] = walk
                walk = came[t, every, walk]
            out[some] = label[step[some], block[some] - lo]
        return out

    def _recall(self, split: list[list[str]]) -> list[np.ndarray]:
        """Row numbers of every text's words in the cache of word scores and letter counts."""
        if not hasattr(self, "_c_ids") or len(self._c_ids) > CACHE_ENTRIES:
            self._c_ids: dict[str, int] = {}
            self._c_scores, self._c_letters = np.zeros((0, len(self.langs)), np.float32), np.zeros(0, np.float32)
            self._c_known, self._c_plain = np.zeros(0, np.float32), np.zeros(0, np.float32)
        ids = self._c_ids
        new = sorted(w for w in set().union(*split) if w not in ids)
        if new:
            cores = [core(w) for w in new]
            scores, known = self.word_scores(cores)
            letters = np.array([len(c) for c in cores], np.float32)
            self._c_scores = np.vstack([self._c_scores, scores])
            self._c_letters = np.append(self._c_letters, letters)
            plain = letters * np.array([_DIGIT.search(c) is None for c in cores])  # keys and numbers are no language's words
            self._c_known, self._c_plain = np.append(self._c_known, plain * known), np.append(self._c_plain, plain)
            ids.update(zip(new, range(len(ids), len(ids) + len(new))))
        get = ids.__getitem__
        return [np.fromiter(map(get, words), np.int64, len(words)) for words in split]

    def label(self, texts: list[str]) -> tuple[list[list[str]], list[np.ndarray], list[tuple[str, float]]]:
        return self._walk(texts)[:3]

    def trusted(self, texts: list[str]) -> list[tuple[str, float, float]]:
        """(language, share of letters that the model explains, share of the language's explained letters); of words without digits."""
        _, _, answers, trust = self._walk(texts)
        return [(lang, *t) for (lang, _), t in zip(answers, trust)]

    def _walk(self, texts: list[str]):
        split = [t.split() for t in texts]
        cut, runs = self._cut(split)
        rows = self._recall(cut)
        if not self.langs:
            return split, [np.zeros(len(s), np.int16) for s in split], [("und", 0.0)] * len(texts), [(0.0, 0.0)] * len(texts)
        lengths = np.array([len(r) for r in rows], np.int64)
        labels = np.split(self.paths(self._c_scores[np.concatenate(rows)], lengths), np.cumsum(lengths)[:-1]) if rows else []
        answers, trust = [], []
        for r, path in zip(rows, labels):
            weight = np.bincount(path, self._c_letters[r], len(self.langs)) if len(r) else np.zeros(1)
            total = weight.sum()
            if total > 0:
                known = np.bincount(path, self._c_known[r], len(self.langs)) / max(self._c_plain[r].sum(), 1)
                trust.append((float(known.sum()), float(known[weight.argmax()])))
                answers.append((self.langs[int(weight.argmax())], float(weight.max() / total)))
            else:
                trust.append((0.0, 0.0))
                answers.append(("und", 0.0))
        labels = [path if run is None else self._of_runs(path, self._c_letters[r], run) for path, r, run in zip(labels, rows, runs)]
        return split, labels, answers, trust

    def _cut(self, split: list[list[str]]) -> tuple[list[list[str]], list[np.ndarray | None]]:
        """The pieces of every text's runs, and the number of each one's run (None for a text where nothing was cut)."""
        known = getattr(self, "_c_ids", {})  # pieces only: none of them would be cut again
        odd = {w: p for w in set().union(*split) if w not in known and not (len(w) <= PIECE and w.isascii()) and len(p := pieces(w)) > 1}
        cut, runs = [], []
        for words in split:
            if odd.keys().isdisjoint(words):
                cut.append(words)
                runs.append(None)
            else:
                some = [odd.get(w) or [w] for w in words]
                cut.append([p for ps in some for p in ps])
                runs.append(np.repeat(np.arange(len(some)), [len(ps) for ps in some]))
        return cut, runs

    def _of_runs(self, path: np.ndarray, letters: np.ndarray, run: np.ndarray) -> np.ndarray:
        """One label per run: that of most of its letters, the first language in ties."""
        n = len(self.langs)
        weight = np.bincount(run * n + path, letters + 1e-3, (int(run[-1]) + 1) * n).reshape(-1, n)
        return weight.argmax(axis=1).astype(np.int16)


def counted(text: str) -> tuple[Counter, Counter]:
    """How often each trigram occurs in a text's words, and how many letters each script has."""
    found, scripts = Counter(), Counter()
    for word, k in Counter(core(p) for w in text.split() for p in pieces(w)).items():
        if word:
            for g in grams(word):
                found[g] += k
            scripts[script_of(next(c for c in word if c.isalpha()))] += k * len(word)
    return found, scripts


def fit_counts(counts: dict[str, Counter], scripts: dict[str, Counter]) -> LanguageModel:
    """From every language's counts of trigrams and of letters per script."""
    names = sorted(counts)
    table = {g: i for i, g in enumerate(sorted(set().union(*counts.values()) if counts else ()))}
    logp = np.zeros((len(table) + 1, len(names)), np.float32)
    for j, lang in enumerate(names):
        total = sum(counts[lang].values()) + SMOOTH * (len(table) + 1)
        column = np.full(len(table) + 1, SMOOTH)
        for g, k in counts[lang].items():
            column[table[g]] += k
        logp[:, j] = np.log(column / total)
    if names:
        logp -= logp.max(axis=1, keepdims=True)  # only differences matter; the best language of a trigram pays nothing
    letters = [sum(scripts[x].values()) or 1 for x in names]
    allowed = {s: [scripts[x][s] / k >= MIN_SHARE for x, k in zip(names, letters)] for s in set().union(*scripts.values())}
    return LanguageModel(names, table, logp, {s: a for s, a in allowed.items() if any(a)})


def fit(texts: list[str], langs: list[str]) -> LanguageModel:
    counts, scripts = {x: Counter() for x in langs}, {x: Counter() for x in langs}
    for text, lang in zip(texts, langs):
        found, letters = counted(text)
        counts[lang] += found
        scripts[lang] += letters
    return fit_counts(counts, scripts)


def training_ids(rows: DataFrame, per_language: int) -> DataFrame:
    """Of rows (_id, _lang) the ``per_language`` ids of every language that come first by hash.

    A share of four times as many by another hash is taken first, so that only few rows meet in a language's window.
    """
    sizes = rows.groupBy("_lang").count().collect()  # a row per language
    share = [F.lit(x) for lang, n in sizes for x in (lang, min(1 << 30, -(-(per_language * 4 << 30) // n)))]
    if not share:
        return rows.select("_id", "_lang").limit(0)
    some = rows.where(F.pmod(F.xxhash64(F.lit("share"), "_id"), F.lit(1 << 30)) < F.element_at(F.create_map(*share), F.col("_lang"))).distinct()
    first = F.row_number().over(Window.partitionBy("_lang").orderBy(F.xxhash64("_id"), "_id"))
    return some.withColumn("_n", first).where(F.col("_n") <= per_language).select("_id", "_lang")


def train_languages(docs: DataFrame, per_language: int = 300, text_col: str = "text", lang_col: str = "lang", id_col: str = "doc_id") -> LanguageModel:
    """Fit on a bounded sample: the whole texts of ``per_language`` documents of every language, by hash of the id.

    Texts are counted where they are; only counts of trigrams reach the driver. Rows with equal ids count as one text, the first in order.
    """
    rows = docs.select(F.col(id_col).alias("_id"), F.col(lang_col).alias("_lang"), F.col(text_col).cast("string").alias("_t"))
    rows = rows.where(F.col("_lang").isNotNull() & F.col("_t").isNotNull() & (crc32_of_id(F.col("_id")) % 3 != 1))
    chosen = F.broadcast(training_ids(rows.select("_id", "_lang"), per_language))  # at most ``per_language`` small rows per language
    texts = rows.join(chosen, ["_id", "_lang"]).groupBy("_id", "_lang").agg(F.min("_t").alias("_t")).select("_lang", "_t")

    def run(batches):
        for batch in batches:
            for part in text_slices(batch, 1):
                for lang, text in zip(part.column(0).to_pylist(), part.column(1).to_pylist()):
                    found, scripts = counted(text)
                    names, k = [*found, *scripts], [*found.values(), *scripts.values()]
                    kind = pa.array([True] * len(found) + [False] * len(scripts))
                    yield pa.RecordBatch.from_arrays([pa.array([lang] * len(k), pa.string()), kind, pa.array(names, pa.string()), pa.array(k, pa.int64())], names=["lang", "is_gram", "name", "k"])

    sums = texts.mapInArrow(served(run), "lang string, is_gram boolean, name string, k bigint").groupBy("lang", "is_gram", "name").agg(F.sum("k").alias("k")).collect()
    counts: dict[str, Counter] = {}
    scripts: dict[str, Counter] = {}
    for lang, is_gram, name, k in sums:
        counts.setdefault(lang, Counter())
        scripts.setdefault(lang, Counter())
        (counts if is_gram else scripts)[lang][name] = k
    return fit_counts(counts, scripts)


def identify(df: DataFrame, model: LanguageModel, text_col: str = "text", id_col: str = "doc_id") -> DataFrame:
    """Rows (id, lang_pred, score) for whole texts."""
    shared = df.sparkSession.sparkContext.broadcast(model)  # its size follows the sample, which is bounded

    def run(texts, part):
        answers = shared.value.label(texts)[2]
        return [part.column(0), pa.array([a for a, _ in answers], pa.string()), pa.array([s for _, s in answers], pa.float64())]

    return over_texts(df, text_col, [id_col], f"{id_col} {df.schema[id_col].dataType.simpleString()}, lang_pred string, score double", run, SLICE_BYTES)


def language_spans(df: DataFrame, model: LanguageModel, text_col: str = "text", id_col: str = "doc_id") -> DataFrame:
    """Rows (id, spans array<struct<lang,first_word,words>>): maximal runs of words with one label."""
    shared = df.sparkSession.sparkContext.broadcast(model)

    def run(texts, part):
        m = shared.value
        _, labels, answers = m.label(texts)
        out = []
        for path, (pred, _) in zip(labels, answers):
            if pred == "und" or not len(path):
                out.append([])
                continue
            cuts = [0, *(np.flatnonzero(np.diff(path)) + 1).tolist(), len(path)]
            out.append([{"lang": m.langs[int(path[a])], "first_word": a, "words": b - a} for a, b in zip(cuts, cuts[1:])])
        kind = pa.list_(pa.struct([("lang", pa.string()), ("first_word", pa.int64()), ("words", pa.int64())]))
        return [part.column(0), pa.array(out, kind)]

    schema = f"{id_col} {df.schema[id_col].dataType.simpleString()}, spans array<struct<lang:string,first_word:bigint,words:bigint>>"
    return over_texts(df, text_col, [id_col], schema, run, SLICE_BYTES)


def keep_identified(df: DataFrame, model: LanguageModel, min_score: float = 0.2, langs: tuple[str, ...] | None = None, text_col: str = "text", min_known: float = 0.5) -> DataFrame:
    """The rows whose language is known (and among ``langs``), with all their columns.

    Known: the model explains at least ``min_known`` of the letters (words in a script, and with half of their trigrams, that
    training saw), and the language's own explained letters are at least ``min_score`` of all; words with digits count for neither. A mixed document shares its
    letters between its languages, so the second bound stays below a quarter. Null and empty texts go, as do texts without a letter;
    repeated rows stay or go together; an empty table stays empty.
    """
    shared, at = df.sparkSession.sparkContext.broadcast(model), df.columns.index(text_col)

    def run(batches):
        for batch in batches:
            for part in text_slices(batch, at, SLICE_BYTES):
                answers = shared.value.trusted([t or "" for t in part.column(at).to_pylist()])
                yield part.filter(pa.array([p != "und" and k >= min_known and s >= min_score and (langs is None or p in langs) for p, k, s in answers], pa.bool_()))

    return df.mapInArrow(served(run), df.schema)
