"""Personal data: base patterns, and a character-level bidirectional LSTM with a CRF on top, in numpy.

The base spans (e-mail, IP, card, phone) come from linear scans. The network labels characters with O or B/I of the four
kinds; it is trained here, from generated text with labelled spans, by back-propagation through time and the
CRF's forward-backward. Windows of ``WINDOW`` characters start every ``HOP``; where windows overlap, their emissions are averaged, each
weighed by the distance to its window's edge, and one best path of tags is found over the whole stretch, so a span may be of any length and lie
anywhere in the grid. The path's spans count if they pass their kind's check of numbers, which the network can't do (digits of a card and its
check digit, digits of a phone, four parts up to 255; an address holds an at sign or a written one). Every check thus asks for a digit or
an at sign, and only stretches of windows around them are decoded: between stretches the path is outside of all spans. A stretch with a
span at its edge grows until there is none (a test decodes all windows and compares). Spans that overlap no base span are added;
base spans always stay.

Defined cases: null or empty text has no spans; offsets are code points with exclusive ends; rows with equal ids are read each
for itself; an empty table gives an empty result.
"""

from __future__ import annotations

import hashlib
import random
import re
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame

from webcorpus.llm.common import over_texts, served, text_slices

KINDS = ("email", "ip", "card", "phone")
WINDOW, HOP, HIDDEN = 96, 48, 16
TAGS = 1 + 2 * len(KINDS)  # O, then B and I of each kind
Span = tuple[int, int, int]  # kind, start, end

# ---------------------------------------------------------------- base patterns

_LOCAL_END = re.compile(r"[A-Za-z0-9._%+-]+\Z")
_DOMAIN = re.compile(r"[A-Za-z0-9-]+(?:\.[A-Za-z0-9-]+)+")
_IP = re.compile(r"(?<![0-9])[0-9]++(?:\.[0-9]++){3}")
_CARD = re.compile(r"[0-9](?:[\x20-]?[0-9])+")
_PHONE = re.compile(r"\+[0-9][\x20().0-9-]+[0-9]")
_LOCAL = frozenset("ABCDEFGHIJKLMNOPQRSTUVWXYZabcdefghijklmnopqrstuvwxyz0123456789._%+-")
_DIGIT = re.compile(r"[0-9]")
_NO_DIGIT = re.compile(r"[^0-9]+")


def luhn(digits: str) -> bool:
    odd = [int(c) for c in digits[-1::-2]]
    even = [(0, 2, 4, 6, 8, 1, 3, 5, 7, 9)[int(c)] for c in digits[-2::-2]]
    return (sum(odd) + sum(even)) % 10 == 0


def _emails(text: str) -> list[tuple[int, int]]:
    """The leftmost match before an at sign starts where its run of letters does, so one step back per sign is enough."""
    out, done, at = [], 0, text.find("@")
    while at >= 0:
        start = at
        while start > done and text[start - 1] in _LOCAL:
            start -= 1
        m = _DOMAIN.match(text, at + 1) if start < at else None
        if m:
            out.append((start, m.end()))
        done = m.end() if m else at + 1
        at = text.find("@", done)
    return out


def _card_ok(found: str) -> bool:
    digits = _NO_DIGIT.sub("", found)
    return 13 <= len(digits) <= 19 and luhn(digits)


def _octets(parts: list[str]) -> bool:
    return all(len(p.lstrip("0")) <= 3 and int(p) <= 255 for p in parts)


def base_spans(text: str) -> list[Span]:
    """By kind, then start."""
    out = [(0, a, b) for a, b in _emails(text)]
    if not _DIGIT.search(text):
        return out
    out += [(1, *m.span()) for m in _IP.finditer(text) if _octets(m[0].split("."))]
    out += [(2, *m.span()) for m in _CARD.finditer(text) if m.end() - m.start() >= 13 and _card_ok(m[0])]
    if "+" in text:
        out += [(3, *m.span()) for m in _PHONE.finditer(text) if 9 <= len(_NO_DIGIT.sub("", m[0])) <= 15]
    return out


# ---------------------------------------------------------------- characters

_MARKS = ".,@+-()[]{}:;/\\_%'\"#*=&!?|<>~$"
CLASSES = 4 + 26 + 1 + len(_MARKS)


def _class_table() -> np.ndarray:
    table = np.ones(256, np.int64)  # 0 pads, 1 is any other letter, 2 a space, 3 a line end
    table[[9, 32, 160]], table[[10, 13]] = 2, 3
    for i in range(26):
        table[[65 + i, 97 + i]] = 4 + i
    table[48:58] = 30
    for i, c in enumerate(_MARKS):
        table[ord(c)] = 31 + i
    return table


_TABLE = _class_table()


def classes_of(text: str) -> np.ndarray:
    return _TABLE[np.minimum(np.frombuffer(text.encode("utf-32-le", "surrogatepass"), np.uint32), 255)]


# ---------------------------------------------------------------- network


def _sigmoid(x: np.ndarray) -> np.ndarray:
    return 0.5 * np.tanh(0.5 * x) + 0.5


@dataclass
class Tagger:
    """Weights: input rows (2, CLASSES, 4H), recurrence (2, H, 4H), output (2H, TAGS) and its bias, transitions, start."""

    w: list[np.ndarray]

    @staticmethod
    def new(seed: int) -> Tagger:
        r = np.random.default_rng(seed)
        h = HIDDEN
        inputs = r.normal(0, 0.3, (2, CLASSES, 4 * h))
        inputs[:, :, h : 2 * h] += 0.5  # remember at first
        shapes = [inputs, r.normal(0, 1 / np.sqrt(h), (2, h, 4 * h)), r.normal(0, 0.2, (2 * h, TAGS)), np.zeros(TAGS), np.zeros((TAGS, TAGS)), np.zeros(TAGS)]
        return Tagger([x.astype(np.float32) for x in shapes])

    def forward(self, x: np.ndarray, keep: bool = False):
        """Emissions (T, B, TAGS) of class ids (B, T); with ``keep`` also what back-propagation needs."""
        inputs, rec, out, bias = self.w[:4]
        b, steps = x.shape
        h = HIDDEN
        seq = np.stack([x.T, x.T[::-1]])  # (2, T, B)
        state, cell = np.zeros((2, b, h), np.float32), np.zeros((2, b, h), np.float32)
        hidden, saved = np.empty((2, steps, b, h), np.float32), []
        for t in range(steps):
            z = state @ rec
            z[0] += inputs[0][seq[0, t]]
            z[1] += inputs[1][seq[1, t]]
            gates, g = _sigmoid(z[..., : 3 * h]), np.tanh(z[..., 3 * h :])
            before = cell
            cell = gates[..., h : 2 * h] * before + gates[..., :h] * g
            squashed = np.tanh(cell)
            if keep:
                saved.append((state, before, gates, g, squashed))
            state = gates[..., 2 * h :] * squashed
            hidden[:, t] = state
        both = np.concatenate([hidden[0], hidden[1][::-1]], axis=2)
        return both @ out + bias, (seq, both, saved)

    def viterbi(self, emit: np.ndarray) -> np.ndarray:
        """Best tags (B, T)."""
        trans, start = self.w[4:]
        steps, b, _ = emit.shape
        score, back = emit[0] + start, np.empty((steps, b, TAGS), np.int8)
        for t in range(1, steps):
            through = score[:, :, None] + trans
            back[t] = through.argmax(axis=1)
            score = through.max(axis=1) + emit[t]
        tags, rows = np.empty((b, steps), np.int8), np.arange(b)
        tags[:, -1] = score.argmax(axis=1)
        for t in range(steps - 1, 0, -1):
            tags[:, t - 1] = back[t][rows, tags[:, t]]
        return tags

    def loss_and_grads(self, x: np.ndarray, y: np.ndarray) -> tuple[float, list[np.ndarray]]:
        """Mean negative log-likelihood of the tags ``y`` (B, T) and its gradients."""
        inputs, rec, out, _, trans, start = self.w
        emit, (seq, both, saved) = self.forward(x, keep=True)
        steps, b, _ = emit.shape
        h, rows, y = HIDDEN, np.arange(b), y.T

        def logsum(v, axis):
            top = v.max(axis=axis, keepdims=True)
            return np.log(np.exp(v - top).sum(axis=axis)) + np.squeeze(top, axis)

        alpha, beta = np.empty_like(emit), np.zeros_like(emit)
        alpha[0] = emit[0] + start
        for t in range(1, steps):
            alpha[t] = logsum(alpha[t - 1][:, :, None] + trans, 1) + emit[t]
        for t in range(steps - 2, -1, -1):
            beta[t] = logsum(trans + (emit[t + 1] + beta[t + 1])[:, None, :], 2)
        log_z = logsum(alpha[-1], 1)
        gold = emit[0][rows, y[0]] + start[y[0]]
        d_emit = np.exp(alpha + beta - log_z[None, :, None])
        d_start = d_emit[0].sum(axis=0)
        d_trans = np.zeros_like(trans)
        for t in range(1, steps):
            gold = gold + emit[t][rows, y[t]] + trans[y[t - 1], y[t]]
            pair = alpha[t - 1][:, :, None] + trans + (emit[t] + beta[t])[:, None, :] - log_z[:, None, None]
            d_trans += np.exp(pair).sum(axis=0)
            np.add.at(d_trans, (y[t - 1], y[t]), -1)
        np.add.at(d_start, y[0], -1)
        for t in range(steps):
            d_emit[t][rows, y[t]] -= 1
        d_emit /= b
        flat, d_flat = both.reshape(-1, 2 * h), d_emit.reshape(-1, TAGS)
        d_both = (d_flat @ out.T).reshape(steps, b, 2 * h)
        d_hidden = np.stack([d_both[..., :h], d_both[::-1, :, h:]])
        d_inputs, d_rec = np.zeros_like(inputs), np.zeros_like(rec)
        every_dz = np.empty((2, steps, b, 4 * h), np.float32)
        d_state, d_cell = np.zeros((2, b, h), np.float32), np.zeros((2, b, h), np.float32)
        for t in range(steps - 1, -1, -1):
            state, before, gates, g, squashed = saved[t]
            i, f, o = gates[..., :h], gates[..., h : 2 * h], gates[..., 2 * h :]
            d_state = d_state + d_hidden[:, t]
            d_cell = d_cell + d_state * o * (1 - squashed**2)
            dz = np.concatenate([d_cell * g * i * (1 - i), d_cell * before * f * (1 - f), d_state * squashed * o * (1 - o), d_cell * i * (1 - g**2)], axis=2)
            d_cell = d_cell * f
            d_rec += state.transpose(0, 2, 1) @ dz
            every_dz[:, t] = dz
            d_state = dz @ rec.transpose(0, 2, 1)
        for k in (0, 1):
            one_hot = (seq[k].ravel()[None, :] == np.arange(CLASSES)[:, None]).astype(np.float32)
            d_inputs[k] = one_hot @ every_dz[k].reshape(-1, 4 * h)
        return float((log_z - gold).mean()), [d_inputs, d_rec, flat.T @ d_flat, d_flat.sum(axis=0), d_trans / b, d_start / b]


# ---------------------------------------------------------------- labelled text


def labelled_text(rng: random.Random, chars: int = WINDOW) -> tuple[str, list[Span]]:
    """Prose of invented words with personal data of known kinds, and with numbers that are none."""
    digit = lambda n: f"{rng.randrange(10**n):0{n}d}"
    pick = lambda *a: rng.choice(a)
    letters = "aaabcdeeeefghiiijklmnnoooprrsssttuuvwyzéüñ"
    word = lambda: "".join(rng.choices(letters, k=rng.randint(2, 8)))

    def card() -> str:
        body = digit(15)
        body += next(str(d) for d in range(10) if luhn(body + str(d)))
        sep = pick("", "", " ", "-", ".")
        return sep.join(body[i : i + 4] for i in range(0, 16, 4))

    def phone() -> str:
        a, b, c = digit(3), digit(3), digit(4)
        return pick(f"+{digit(1)} ({a}) {b}-{c}", f"({a}) {b}-{c}", f"{a}-{b}-{c}", f"+{digit(2)} {a} {b}{c}", f"+{digit(2)}-{a}-{b}-{c}", f"{a}.{b}.{c}", f"00{digit(2)} {a} {b}{c}", f"+{digit(2)} {digit(2)} {digit(2)} {digit(2)} {digit(2)}")

    def email() -> str:
        who = pick(word(), f"{word()}.{word()}", f"{word()}{digit(2)}", f"{word()}.{digit(2)}").replace("é", "e").replace("ü", "u").replace("ñ", "n")
        host = pick("mail", "example", "post", "web") + pick("", digit(1))
        end = pick("com", "org", "de", "net", "example.com")
        return pick(f"{who}@{host}.{end}", f"{who}@{host}.{end}", f"{who} [at] {host}.{end}", f"{who} (at) {host}.{end}", f"{who} [at] {host} [dot] {end}", f"{who} [ at ] {host} [ dot ] {end}", f"{who}(at){host}(dot){end}", f"{who} @ {host}.{end}")

    ip = lambda: ".".join(str(rng.randrange(256)) for _ in range(4))
    shapes = ("dddd", "dd", "dd:dd", "20dd-dd-dd", "dd.dd.20dd", "vd.d.dd", "d,ddd,ddd", "#dddddd", "ddd%", "$dd.dd", "d" * 9, "d" * 20, 'token = "' + "x" * 40 + '"', "ddd-dd", "[dd]", "(dddd)", "ddd ddd", "(at)", "@wwww")
    draws = {"d": "0123456789", "x": "0123456789abcdef", "w": letters}
    other = lambda: "".join(rng.choice(draws[c]) if c in draws else c for c in rng.choice(shapes))
    text, spans = "", []
    if rng.random() < 0.5:
        text = word()[rng.randint(0, 2) :] + " "
    while len(text) < chars + 40:
        roll = rng.random()
        if roll < 0.28:
            kind = rng.randrange(4)
            made = (email, ip, card, phone)[kind]()
            spans.append((kind, len(text), len(text) + len(made)))
            text += made
        elif roll < 0.45:
            text += other()
        else:
            text += pick(str, str.capitalize, str.upper)(word())
        text += pick(" ", " ", " ", " ", ". ", ", ", "\n", "### ", "!! ", " | ", ": ")
    return text, spans


def training_windows(n: int, rng: random.Random) -> tuple[np.ndarray, np.ndarray]:
    x, y = np.zeros((n, WINDOW), np.int64), np.zeros((n, WINDOW), np.int64)
    for r in range(n):
        text, spans = labelled_text(rng)
        at = rng.randrange(max(1, len(text) - WINDOW))
        tags = np.zeros(len(text), np.int64)
        for kind, a, b in spans:
            tags[a], tags[a + 1 : b] = 1 + 2 * kind, 2 + 2 * kind
        x[r], y[r] = classes_of(text[at : at + WINDOW]), tags[at : at + WINDOW]
    return x, y


def train_tagger(steps: int = 300, batch: int = 48, rate: float = 0.025, seed: int = 11) -> Tagger:
    rng, net = random.Random(seed), Tagger.new(seed)
    moments = [(np.zeros_like(p), np.zeros_like(p)) for p in net.w]
    for step in range(1, steps + 1):
        _, grads = net.loss_and_grads(*training_windows(batch, rng))
        norm = np.sqrt(sum(float((g**2).sum()) for g in grads))
        lr = rate * (1 - 0.95 * step / steps)
        for p, g, (m, v) in zip(net.w, grads, moments):
            g = g * min(1, 5 / (norm + 1e-9))
            m += 0.1 * (g - m)
            v += 0.02 * (g * g - v)
            p -= (lr * (m / (1 - 0.9**step)) / (np.sqrt(v / (1 - 0.98**step)) + 1e-7)).astype(np.float32)
    return net


_trained: dict[tuple, Tagger] = {}


def tagger(**how) -> Tagger:
    """Trained once per process and setting."""
    key = tuple(sorted(how.items()))
    if key not in _trained:
        _trained[key] = train_tagger(**how)
    return _trained[key]


# ---------------------------------------------------------------- decoding

_AT = re.compile(r"@|[\[(]\s?at\s?[\])]", re.IGNORECASE)
TRIGGER = re.compile(rf"[0-9]|{_AT.pattern}", re.IGNORECASE)
_NUMBER = re.compile(r"[0-9]+")
#: Weights of a window's emissions where windows overlap.
_TAPER = np.minimum(np.arange(1, WINDOW + 1), np.arange(WINDOW, 0, -1)).astype(np.float32)
#: Characters times stretches that walk together.
CELLS = 1 << 18


def sound(kind: int, found: str) -> bool:
    """The checks of numbers; which characters make up a span is the network's say."""
    if kind == 0:
        at = _AT.search(found)
        return at is not None and any(map(str.isalnum, found[: at.start()])) and any(map(str.isalnum, found[at.end() :]))
    numbers = _NUMBER.findall(found)
    digits = "".join(numbers)
    if any(map(str.isalpha, found)):
        return False
    if kind == 1:
        return len(numbers) == 4 and _octets(numbers)
    if kind == 2:
        return 13 <= len(digits) <= 19 and luhn(digits)
    return 9 <= len(digits) <= 15 and not found.isdigit()


def windows_with_triggers(text: str) -> set[int]:
    """Numbers of the grid's windows that hold (the start of) a trigger, and of their neighbours."""
    out: set[int] = set()
    last = max(0, -(-(len(text) - WINDOW) // HOP))  # the window that reaches the end
    for m in TRIGGER.finditer(text):
        p = m.start()
        out.update(range(max(0, -(-(p - WINDOW + 1) // HOP) - 1), min(p // HOP + 1, last) + 1))
    return out


def stretches(windows: set[int]) -> list[tuple[int, int]]:
    """Runs of consecutive window numbers as (first, last)."""
    order = sorted(windows)
    cuts = [i for i in range(1, len(order)) if order[i] > order[i - 1] + 1]
    return [(order[a], order[b - 1]) for a, b in zip([0, *cuts], [*cuts, len(order)])] if order else []


def _path_spans(emits: list[np.ndarray], net: Tagger) -> list[list[Span]]:
    """Spans of the best path of every stretch (emissions by character), which lies between characters outside of all spans."""
    out: list[list[Span]] = [[] for _ in emits]
    order = sorted(range(len(emits)), key=lambda i: len(emits[i]))
    at = 0
    while at < len(order):
        end = at + 1
        while end < len(order) and (end + 1 - at) * (len(emits[order[end]]) + 2) <= CELLS:
            end += 1
        some, at = order[at:end], end
        batch = np.full((len(emits[some[-1]]) + 2, len(some), TAGS), -1e4, np.float32)
        batch[:, :, 0] = 0
        for k, i in enumerate(some):
            batch[1 : len(emits[i]) + 1, k] = emits[i]
        tags = net.viterbi(batch)
        for k in np.flatnonzero(tags.any(axis=1)).tolist():
            path = tags[k, 1 : len(emits[some[k]]) + 1].astype(np.int64)
            kind = (path + 1) // 2  # 0 outside
            begins = np.flatnonzero((path > 0) & ((path % 2 == 1) | (np.append(0, kind[:-1]) != kind)))
            stops = np.append(begins[1:], len(path))
            for a, b in zip(begins.tolist(), stops.tolist()):
                outside = np.flatnonzero(kind[a:b] != kind[a])
                out[some[k]].append((int(kind[a]) - 1, a, a + int(outside[0]) if len(outside) else b))
    return out


def tagged_spans(texts: list[str], net: Tagger, everywhere: bool = False, rows: int = 1024) -> list[list[Span]]:
    """The network's sound spans per text, by start. ``everywhere`` decodes all windows (for tests)."""
    last = [max(0, -(-(len(t) - WINDOW) // HOP)) for t in texts]
    wanted = [set(range(n + 1)) if everywhere else windows_with_triggers(t) for t, n in zip(texts, last)]
    out: list[list[Span]] = [[] for _ in texts]
    turn = [(i, a, b) for i, w in enumerate(wanted) for a, b in stretches(w)]
    classes: dict[int, np.ndarray] = {}
    while turn:
        emits, weights = [], []
        pending: list[tuple[int, int, np.ndarray]] = []  # stretch, first character in it, classes

        def flush() -> None:
            x = np.zeros((len(pending), WINDOW), np.int64)
            for r, (_, _, piece) in enumerate(pending):
                x[r, : len(piece)] = piece
            emit = net.forward(x)[0]
            for r, (s, at, piece) in enumerate(pending):
                emits[s][at : at + len(piece)] += emit[: len(piece), r] * _TAPER[: len(piece), None]
                weights[s][at : at + len(piece)] += _TAPER[: len(piece)]
            pending.clear()

        for s, (i, a, b) in enumerate(turn):
            if i not in classes:
                classes[i] = classes_of(texts[i])
            size = min(len(texts[i]), b * HOP + WINDOW) - a * HOP
            emits.append(np.zeros((size, TAGS), np.float32))
            weights.append(np.zeros(size, np.float32))
            for k in range(a, b + 1):
                pending.append((s, (k - a) * HOP, classes[i][k * HOP : k * HOP + WINDOW]))
                if len(pending) >= rows:
                    flush()
        if pending:
            flush()
        found = _path_spans([e / w[:, None] for e, w in zip(emits, weights)], net)
        grown: dict[int, set[int]] = {}
        for (i, a, b), spans, emit in zip(turn, found, emits):
            more = set()
            if spans and spans[0][1] == 0 and a > 0:
                more |= {a - 1, a - 2} if a > 1 else {a - 1}
            if spans and spans[-1][2] == len(emit) and b < last[i]:
                more |= {b + 1, b + 2} if b + 1 < last[i] else {b + 1}
            if more:
                grown.setdefault(i, set()).update(more)
        # a text with a stretch that has grown is decoded anew, since stretches may now meet
        for (i, a, _), spans in zip(turn, found):
            if i not in grown:
                out[i] += [(k, a * HOP + x, a * HOP + y) for k, x, y in spans if sound(k, texts[i][a * HOP + x : a * HOP + y])]
        turn = []
        for i, more in grown.items():
            wanted[i] |= more
            turn += [(i, a, b) for a, b in stretches(wanted[i])]
        classes = {i: classes[i] for i in grown}
    return out


def all_spans(texts: list[str], net: Tagger) -> list[tuple[list[Span], list[Span]]]:
    """Per text: base spans, and base plus added spans, each by kind, then start."""
    out = []
    for text, tagged in zip(texts, tagged_spans(texts, net)):
        base = base_spans(text)
        added = [s for s in tagged if all(s[2] <= a or s[1] >= b for _, a, b in base)]
        out.append((base, sorted(base + added)))
    return out


def detect_personal_data(df: DataFrame, net: Tagger, text_col: str = "text", id_col: str = "doc_id") -> DataFrame:
    """Rows (id, spans array<struct<kind,start,end,base>>)."""

    def run(texts, part):
        spans = [[{"kind": KINDS[k], "start": a, "end": b, "base": (k, a, b) in set(base)} for k, a, b in every] for base, every in all_spans(texts, net)]
        kind = pa.list_(pa.struct([("kind", pa.string()), ("start", pa.int64()), ("end", pa.int64()), ("base", pa.bool_())]))
        return [part.column(0), pa.array(spans, kind)]

    schema = f"{id_col} {df.schema[id_col].dataType.simpleString()}, spans array<struct<kind:string,start:bigint,`end`:bigint,base:boolean>>"
    return over_texts(df, text_col, [id_col], schema, run)


def personal_digest(df: DataFrame, net: Tagger, text_col: str = "text", id_col: str = "doc_id") -> DataFrame:
    """Per row: counts of the base kinds, SHA-256 of the base spans, all spans as text, and the number of added ones."""

    def run(texts, part):
        found = all_spans(texts, net)
        written = lambda spans: ",".join(f"{KINDS[k]}:{a}:{b}" for k, a, b in spans)
        counts = [pa.array([sum(s[0] == k for s in base) for base, _ in found], pa.int64()) for k in range(len(KINDS))]
        digest = [hashlib.sha256(written(base).encode()).hexdigest() for base, _ in found]
        added = [len(every) - len(base) for base, every in found]
        return [part.column(0), *counts, pa.array(digest, pa.string()), pa.array([written(e) for _, e in found], pa.string()), pa.array(added, pa.int64())]

    id_type = df.schema[id_col].dataType.simpleString()
    schema = f"{id_col} {id_type}, " + ", ".join(f"n_{k} bigint" for k in KINDS) + ", base_sha256 string, spans string, n_added bigint"
    return over_texts(df, text_col, [id_col], schema, run)


def masked(text: str, spans: list[Span]) -> str:
    """The text with every span replaced by its kind; of overlapping spans the union is replaced, named by the first."""
    out, at = [], 0
    for kind, a, b in sorted(spans, key=lambda s: (s[1], -s[2])):
        if a >= at:
            out += [text[at:a], f"[{KINDS[kind].upper()}]"]
        at = max(at, b)
    return "".join([*out, text[at:]])


def mask_personal_data(df: DataFrame, net: Tagger, text_col: str = "text", length_col: str | None = None) -> DataFrame:
    """The rows with masked texts (null stays null) and, if ``length_col`` is named, their new lengths; other columns stay."""
    at = df.columns.index(text_col)
    length_at = df.columns.index(length_col) if length_col else None

    def run(batches):
        for batch in batches:
            for part in text_slices(batch, at):
                texts = part.column(at).to_pylist()
                spans = all_spans([t or "" for t in texts], net)
                new = [None if t is None else masked(t, every) if every else t for t, (_, every) in zip(texts, spans)]
                columns = list(part.columns)
                columns[at] = pa.array(new, part.schema.field(at).type)
                if length_at is not None:
                    columns[length_at] = pa.array([None if t is None else len(t) for t in new], part.schema.field(length_at).type)
                yield pa.RecordBatch.from_arrays(columns, schema=part.schema)

    return df.mapInArrow(served(run), df.schema)
