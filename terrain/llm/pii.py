"""Personal data in texts: four fixed patterns, and a character-level bidirectional LSTM with a CRF on top.

The model is trained in numpy, when first needed, from labelled spans: texts made up from invented words, with addresses,
numbers and look-alikes put in by rule (`made_texts`), of which the places are known. A text is covered by windows of `WINDOW`
characters every `CELL`, so that each place is read in two windows. Windows are decoded by Viterbi and reconciled over the whole
text: a character takes the tag of the window where it stands most central (its own `CELL` in the middle), runs of one tag
are spans, and a span must have what its kind can't do without (`holds`). Where a pattern found a span, the model adds none.

Windows are decoded only where a span that is added could stand (`needed`): around what `holds` asks for, unless a pattern's span
has it already, and further as long as a run of one tag goes on. The spans are those of reading every window, which a test
holds against `every=True`.

A worker holds one batch of texts and a few thousand windows at a time; nothing is shuffled. Places are code points, end exclusive.

Defined results: a null or empty text has no span; ids may be null or repeated, a row stands for itself; other columns are
ignored (redaction keeps them); an empty table gives an empty result.
"""

from __future__ import annotations

import functools
import hashlib
import re
from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame

from .common import text_of

#: Fixed order of kinds; the tags are 0 for none, then these.
KINDS = ("email", "ip", "card", "phone")
WINDOW, CELL, HIDDEN, EMBED, CHUNK = 64, 32, 16, 12, 2048
EDGE = (WINDOW - CELL) // 2  # what a window reads on either side of its cell

_DOMAIN = re.compile(r"[A-Za-z0-9-]+(?:\.[A-Za-z0-9-]+)+")
_LOCAL_CHARS = frozenset("ABCDEFGHIJKLMNOPQRSTUVWXYZabcdefghijklmnopqrstuvwxyz0123456789._%+-")
_IP = re.compile(r"(?<![0-9])[0-9]++(?:\.[0-9]++){3}")
_CARD = re.compile(r"[0-9](?:[\x20-]?[0-9])++")
_PHONE = re.compile(r"\+[0-9][\x20().0-9-]+[0-9]")
_NOT_DIGIT = re.compile(r"[^0-9]")
#: An @ or an `at` that is no part of a word, and after it a host with a dot inside; a host has 253 characters at most, a name 64.
_AT, _HOST = r"(?:@|(?<![^\W_])[aA][tT](?![^\W_]))", r"[^\s@]{0,253}?[^\W_]\.[^\W_]{2}"
_BEFORE_HOST = re.compile(rf"{_AT}(?=[\])]?\s?{_HOST})")
_ADDRESS = re.compile(rf"[^\s@]{{1,64}}\s?[\[(]?{_AT}[\])]?\s?{_HOST}[^\s@]{{0,253}}")
#: Numbers with what may part them; those of an address, a card or a telephone have 7 characters and 4 digits at least.
_NUMBERS = re.compile(r"[0-9][0-9() .-]{5,}[0-9]")
_IP_ALONE = re.compile(r"[0-9]{1,3}(?:\.[0-9]{1,3}){3}")
_CARD_ALONE = re.compile(r"[0-9]+(?:[ .-]?[0-9]+)*")
_AROUND = " \t\n\r.,;:-)\"'#"
_PHONE_ALONE = re.compile(r"\+?\(?[0-9][0-9() .-]*[0-9]")


def luhn(digits: str) -> bool:
    own = [ord(c) - 48 for c in reversed(digits)]
    return (sum(own[::2]) + sum(d * 2 - 9 * (d > 4) for d in own[1::2])) % 10 == 0


def base_spans(text: str) -> list[tuple[int, int, int]]:
    """(kind, start, end) of the fixed patterns, by kind and start."""
    out, last, at = [], 0, text.find("@")
    while at >= 0:
        start = at
        while start > last and text[start - 1] in _LOCAL_CHARS:
            start -= 1
        if start < at and (m := _DOMAIN.match(text, at + 1)):
            out.append((0, start, m.end()))
            last = m.end()
        at = text.find("@", max(at + 1, last))
    out += [(1, m.start(), m.end()) for m in _IP.finditer(text) if all(len(p.lstrip("0")) <= 3 and int(p.lstrip("0") or 0) <= 255 for p in m[0].split("."))]
    for m in _CARD.finditer(text):
        if m.end() - m.start() >= 16:
            digits = _NOT_DIGIT.sub("", m[0])
            if 16 <= len(digits) <= 19 and luhn(digits):
                out.append((2, m.start(), m.end()))
    if "+" in text:
        out += [(3, m.start(), m.end()) for m in _PHONE.finditer(text) if 8 <= len(_NOT_DIGIT.sub("", m[0])) <= 15]
    return out


def _kinds_of_characters() -> np.ndarray:
    """ASCII by itself, but digits, capitals and control characters (other than line ends) are alike."""
    out = np.arange(128, dtype=np.uint8)
    out[:32] = 3
    out[10], out[48:58], out[65:91] = 10, 48, 65
    return out


_ASCII = _kinds_of_characters()


def codes(text: str) -> np.ndarray:
    """Characters as small numbers: kinds of ASCII, other letters 1, everything else beyond ASCII 2."""
    points = np.frombuffer(text.encode("utf-32-le", "surrogatepass"), np.uint32)
    return np.where(points < 128, _ASCII[np.minimum(points, 127)], np.where(points < 0x250, 1, 2)).astype(np.uint8)


VOCABULARY = 128


@dataclass
class Tagger:
    """Weights by name; `forward` and `backward` LSTMs read a window each from its own end."""

    weights: dict[str, np.ndarray]

    def lstm(self, chars: np.ndarray, side: str, keep: list | None = None) -> np.ndarray:
        """chars: (T, N) codes in reading order. Hidden states (T, N, HIDDEN)."""
        w = self.weights
        table = w["embed"] @ w[f"{side}_x"] + w[f"{side}_b"]
        h = np.zeros((chars.shape[1], HIDDEN), np.float32)
        c, out = h.copy(), np.empty((*chars.shape, HIDDEN), np.float32)
        for t in range(len(chars)):
            z = table[chars[t]] + h @ w[f"{side}_h"]
            gates = 1 / (1 + np.exp(-z[:, : 3 * HIDDEN]))
            i, f, o = gates[:, :HIDDEN], gates[:, HIDDEN : 2 * HIDDEN], gates[:, 2 * HIDDEN :]
            g = np.tanh(z[:, 3 * HIDDEN :])
            before, h_before = c, h
            c = f * before + i * g
            tc = np.tanh(c)
            h = o * tc
            out[t] = h
            if keep is not None:
                keep.append((h_before, before, i, f, o, g, tc))
        return out

    def emissions(self, chars: np.ndarray) -> np.ndarray:
        """(T, N, tags) scores of a batch of windows (N, T)."""
        t = np.ascontiguousarray(chars.T)
        both = np.concatenate([self.lstm(t, "f"), self.lstm(t[::-1], "r")[::-1]], 2)
        return both @ self.weights["out"] + self.weights["out_b"]

    def decode(self, chars: np.ndarray) -> np.ndarray:
        """Best tags (N, T) by Viterbi."""
        e, a = self.emissions(chars), self.weights["moves"]
        best, back = e[0], np.empty(e.shape, np.int8)
        for t in range(1, len(e)):
            s = best[:, :, None] + a
            back[t] = s.argmax(1)
            best = s.max(1) + e[t]
        tags = np.empty((len(e), e.shape[1]), np.int8)
        tags[-1] = best.argmax(1)
        rows = np.arange(e.shape[1])
        for t in range(len(e) - 1, 0, -1):
            tags[t - 1] = back[t][rows, tags[t]]
        return tags.T


def _log_sum(x: np.ndarray, axis: int) -> np.ndarray:
    m = x.max(axis, keepdims=True)
    return (m + np.log(np.exp(x - m).sum(axis, keepdims=True))).squeeze(axis)


def _gradients(model: Tagger, chars: np.ndarray, tags: np.ndarray) -> tuple[float, dict[str, np.ndarray]]:
    """Mean negative log-likelihood of a batch under the CRF, and its gradients."""
    w, (n, steps) = model.weights, chars.shape
    t = np.ascontiguousarray(chars.T)
    kept_f, kept_r = [], []
    hidden = np.concatenate([model.lstm(t, "f", kept_f), model.lstm(t[::-1], "r", kept_r)[::-1]], 2)
    e, a, y = hidden @ w["out"] + w["out_b"], w["moves"], tags.T
    ahead, behind = np.empty_like(e), np.zeros_like(e)
    ahead[0] = e[0]
    for k in range(1, steps):
        ahead[k] = _log_sum(ahead[k - 1][:, :, None] + a, 1) + e[k]
    for k in range(steps - 2, -1, -1):
        behind[k] = _log_sum(a + (e[k + 1] + behind[k + 1])[:, None, :], 2)
    total = _log_sum(ahead[-1], 1)
    rows = np.arange(n)
    gold = e[np.arange(steps)[:, None], rows, y].sum(0) + a[y[:-1], y[1:]].sum(0)
    d_e = np.exp(ahead + behind - total[:, None])
    d_e[np.arange(steps)[:, None], rows, y] -= 1
    d_e /= n * steps
    d_a = np.zeros_like(a)
    for k in range(steps - 1):
        d_a += np.exp(ahead[k][:, :, None] + a + (e[k + 1] + behind[k + 1])[:, None, :] - total[:, None, None]).sum(0)
    np.add.at(d_a, (y[:-1].ravel(), y[1:].ravel()), -1)
    grads = {"moves": (d_a / (n * steps)).astype(np.float32), "out": np.einsum("tnh,tnk->hk", hidden, d_e), "out_b": d_e.sum((0, 1)), "embed": np.zeros_like(w["embed"])}
    d_hidden = d_e @ w["out"].T
    for side, kept, read, d_out in (("f", kept_f, t, d_hidden[..., :HIDDEN]), ("r", kept_r, t[::-1], d_hidden[::-1, :, HIDDEN:])):
        d_h = np.zeros((n, HIDDEN), np.float32)
        d_c = np.zeros((n, HIDDEN), np.float32)
        d_wh, d_table = np.zeros_like(w[f"{side}_h"]), np.zeros((VOCABULARY, 4 * HIDDEN), np.float32)
        known = np.arange(VOCABULARY)[:, None]
        for k in range(steps - 1, -1, -1):
            h_before, before, i, f, o, g, tc = kept[k]
            d_h = d_h + d_out[k]
            d_c = d_c + d_h * o * (1 - tc * tc)
            d_z = np.concatenate([d_c * g * i * (1 - i), d_c * before * f * (1 - f), d_h * tc * o * (1 - o), d_c * i * (1 - g * g)], 1)
            d_wh += h_before.T @ d_z
            d_table += (known == read[k]).astype(np.float32) @ d_z
            d_h, d_c = d_z @ w[f"{side}_h"].T, d_c * f
        grads |= {f"{side}_h": d_wh, f"{side}_x": w["embed"].T @ d_table, f"{side}_b": d_table.sum(0)}
        grads["embed"] = grads["embed"] + d_table @ w[f"{side}_x"].T
    return float((total - gold).mean() / steps), grads


def made_texts(n: int, seed: int) -> list[tuple[str, list[tuple[int, int, int]]]]:
    """n texts of invented prose with personal data and look-alikes put in, and the (kind, start, end) of the data."""
    rng = np.random.default_rng(seed)
    pick = lambda options: options[rng.integers(len(options))]
    digits = lambda k: "".join(map(str, rng.integers(0, 10, k)))
    letters = lambda k, extra="": "".join(pick("abcdefghijklmnopqrstuvwxyz" + extra) for _ in range(k))

    def word() -> str:
        w = "".join(pick(("th", "er", "an", "in", "on", "re", "é", "ü", "ción", "ung", "st", "ou", "le", "que", "ß", "ñ", "a", "o")) for _ in range(rng.integers(1, 5)))
        return w.capitalize() if rng.random() < 0.15 else w

    def card() -> str:
        d = pick("3456") + digits(rng.integers(14, 18))
        d += next(str(c) for c in range(10) if luhn(d + str(c)))
        sep = pick(("", "", " ", "-", "."))
        return sep.join(d[i : i + 4] for i in range(0, len(d), 4))

    def phone() -> str:
        a, b, c = digits(3), digits(3), digits(4)
        return pick((f"+{rng.integers(1, 99)} ({a}) {b}-{c}", f"+{rng.integers(1, 99)} {a} {b} {c}", f"+{rng.integers(1, 9)}-{a}-{b}-{c}", f"({a}) {b}-{c}", f"{a}-{b}-{c}", f"00{rng.integers(10, 99)} {a} {b}{c}", f"+{rng.integers(1, 99)}{a}{b}{c}", f"{a}.{b}.{c}"))

    def email() -> str:
        host = f"{letters(rng.integers(3, 10))}{pick(('', '', digits(1), '-' + letters(4)))}.{pick(('com', 'org', 'example.com', 'net', 'co.uk', 'de', 'fr'))}"
        name = f"{letters(rng.integers(2, 11))}{pick(('', '', '.', '_'))}{pick(('', letters(rng.integers(3, 8)), digits(2)))}"
        return name + pick(("@", "@", " @ ", "[at]", "(at)", " [at] ", " (at) ", " at ")) + host

    def ip() -> str:
        return ".".join(str(rng.integers(0, 256)) for _ in range(4))

    def other() -> str:
        return pick((digits(rng.integers(1, 6)), f"{rng.integers(1900, 2030)}-{rng.integers(1, 13):02d}-{rng.integers(1, 29):02d}", f"{digits(1)}.{digits(1)}.{digits(2)}", f"{digits(2)}.{digits(2)}", "".join(pick("0123456789abcdef") for _ in range(rng.integers(12, 40))), f"{rng.integers(0, 24)}:{rng.integers(10, 60)}", f"@{letters(6)}", f"$ {digits(3)}.{digits(2)}", f"### {digits(2)} $$$", f"{digits(rng.integers(6, 16))}", "AKIA" + "".join(pick("ABCDEFGH0123456789") for _ in range(16)), f"v{digits(1)}.{digits(1)}.{digits(1)}-{letters(3)}", f"{word()} at {word()}{pick(('. ', '.'))}{word()}", f"{word()} at {word()}"))

    makers = (email, ip, card, phone)
    out = []
    for _ in range(n):
        text, spans, share = pick(("", "", "\n")), [], pick((0.05, 0.2))
        for _ in range(int(rng.integers(1, 40))):
            r = rng.random()
            kind = int(rng.integers(0, 4)) if r < share else -1
            piece = makers[kind]() if kind >= 0 else other() if r < share + 0.1 else word()
            lead, tail = pick(("", "", "", "", '"', "(", "### ")), pick((" ", " ", " ", " ", ", ", ". ", "\n", "### ", '" ', ") "))
            if kind >= 0:
                spans.append((kind, len(text) + len(lead), len(text) + len(lead) + len(piece)))
            text += lead + piece + tail
        out.append((text.rstrip() if rng.random() < 0.5 else text, spans))
    return out


def windows(text_codes: np.ndarray) -> np.ndarray:
    """All windows of a text (cells, WINDOW), filled up with spaces beyond its ends."""
    cells = -(-len(text_codes) // CELL)
    padded = np.full(cells * CELL + 2 * EDGE, 32, np.uint8)
    padded[EDGE : EDGE + len(text_codes)] = text_codes
    return np.lib.stride_tricks.sliding_window_view(padded, WINDOW)[::CELL] if cells else np.empty((0, WINDOW), np.uint8)


def examples(n: int, seed: int = 11) -> tuple[np.ndarray, np.ndarray]:
    """Windows of the codes of n made-up texts and their tags."""
    x, y = [], []
    for text, spans in made_texts(n, seed):
        tags = np.zeros(len(text), np.uint8)
        for kind, a, b in spans:
            tags[a:b] = kind + 1
        x.append(windows(codes(text)))
        beyond = windows(tags)
        y.append(np.where(beyond == 32, 0, beyond).astype(np.int8))
    return np.concatenate(x), np.concatenate(y)


@functools.lru_cache(2)
def train(texts: int = 1500, rounds: int = 5, batch: int = 64, rate: float = 0.015, seed: int = 11) -> Tagger:
    """The tagger, by Adam over windows of made-up texts: all that hold data, and each third one of the others."""
    x, y = examples(texts, seed)
    use = y.any(1) | (np.arange(len(x)) % 3 == 0)
    x, y = x[use], y[use]
    n = len(x)
    rng = np.random.default_rng(seed)
    tags = len(KINDS) + 1
    shape = {"embed": (VOCABULARY, EMBED), "out": (2 * HIDDEN, tags), "out_b": (tags,), "moves": (tags, tags)} | {f"{s}_{k}": v for s in "fr" for k, v in (("x", (EMBED, 4 * HIDDEN)), ("h", (HIDDEN, 4 * HIDDEN)), ("b", (4 * HIDDEN,)))}
    w = {k: (rng.normal(0, 0.3 if k == "embed" else 1 / np.sqrt(v[0]), v) if len(v) > 1 and k != "moves" else np.zeros(v)).astype(np.float32) for k, v in shape.items()}
    for s in "fr":
        w[f"{s}_b"][HIDDEN : 2 * HIDDEN] = 1
    model, first, second, step = Tagger(w), {k: np.zeros_like(v) for k, v in w.items()}, {k: np.zeros_like(v) for k, v in w.items()}, 0
    total = rounds * -(-n // batch)
    for _ in range(rounds):
        for rows in np.array_split(rng.permutation(n), -(-n // batch)):
            _, grads = _gradients(model, x[rows], y[rows])
            step += 1
            now = rate * min(1.0, 2.2 * (1 - step / (total + 1)))
            for k, g in grads.items():
                first[k] = 0.9 * first[k] + 0.1 * g
                second[k] = 0.99 * second[k] + 0.01 * g * g
                w[k] -= (now * (first[k] / (1 - 0.9**step)) / (np.sqrt(second[k] / (1 - 0.99**step)) + 1e-8)).astype(np.float32)
    return model


def needed(text: str, taken: list[tuple[int, int]]) -> list[tuple[int, int]]:
    """Places (start, end) of every @ or `at` before a host, and every number of 4 digits or more: a span of `holds` has one of them in it, and if that one
    is inside a span of `taken`, overlaps with it; those are left out."""
    out = [(m.start(), m.end()) for m in _BEFORE_HOST.finditer(text)]
    out += [(m.start(), m.end()) for m in _NUMBERS.finditer(text) if sum(c.isdigit() for c in m[0]) >= 4]
    if not taken:
        return out
    starts, ends = np.array(taken).T
    reach = np.maximum.accumulate(ends)
    before = [int(np.searchsorted(starts, a, "right")) for a, _ in out]
    return [x for x, i in zip(out, before, strict=True) if not i or reach[i - 1] < x[1]]


def holds(kind: int, text: str, start: int, end: int) -> list[tuple[int, int]]:
    """The parts of a run that are spans: the addresses in it, or the whole of it (but what stands around) if it is a number of its kind."""
    piece = text[start:end]
    if kind == 0:
        own = [(start + m.start(), start + m.end()) for m in _ADDRESS.finditer(piece)]
    else:
        lead, tail = len(piece) - len(piece.lstrip(_AROUND)), len(piece) - len(piece.rstrip(_AROUND + "(+"))
        piece = piece[lead : len(piece) - tail]
        digits = _NOT_DIGIT.sub("", piece)
        if kind == 1:
            good = _IP_ALONE.fullmatch(piece) and all(int(p) <= 255 for p in piece.split("."))
        elif kind == 2:
            good = 13 <= len(digits) <= 19 and _CARD_ALONE.fullmatch(piece) and luhn(digits)
        else:
            good = 9 <= len(digits) <= 15 and _PHONE_ALONE.fullmatch(piece) and len(piece) - len(digits) >= 2
        own = [(start + lead, end - tail)] if good else []
    out = []
    for s, e in own:
        while s < e and not (text[s].isalnum() or text[s] in "+("):
            s += 1
        while e > s and not text[e - 1].isalnum():
            e -= 1
        out.append((s, e))
    return out


def _runs(tags: np.ndarray) -> Iterator[tuple[int, int, int]]:
    """(kind, start, end) of runs of one tag."""
    edge = np.flatnonzero(np.diff(tags)) + 1
    for a, b in zip(np.concatenate([[0], edge]).tolist(), np.concatenate([edge, [len(tags)]]).tolist(), strict=True):
        if b > a and tags[a]:
            yield int(tags[a]) - 1, a, b


def tag_texts(model: Tagger, texts: list[str], taken: list[list[tuple[int, int]]] | None = None, every: bool = False) -> list[list[tuple[int, int, int]]]:
    """Spans of the model in each text that lie outside those of `taken`, reconciled over its windows; `every` decodes all windows."""
    out: list[list[tuple[int, int, int]]] = [[] for _ in texts]
    todo: dict[int, tuple[np.ndarray, np.ndarray, np.ndarray]] = {}
    wanted: list[tuple[int, int]] = []
    for k, text in enumerate(texts):
        places = needed(text, taken[k] if taken else [])
        if not places and not every:
            continue
        own = windows(codes(text))
        todo[k] = (own, np.zeros(len(own), bool), np.zeros(len(own) * CELL, np.int8))
        cells = range(len(own)) if every else sorted({c for a, b in places for c in range(a // CELL, (b - 1) // CELL + 1)})
        wanted += [(k, c) for c in cells]
    while wanted:
        more = set()
        for i in range(0, len(wanted), CHUNK):
            part = wanted[i : i + CHUNK]
            for (k, c), own in zip(part, model.decode(np.array([todo[k][0][c] for k, c in part])), strict=True):
                todo[k][2][c * CELL : (c + 1) * CELL] = own[EDGE : EDGE + CELL]
                todo[k][1][c] = True
        for k, c in wanted:  # a run that reaches the end of what is read goes on
            _, read, tags = todo[k]
            if c and not read[c - 1] and tags[c * CELL]:
                more.add((k, c - 1))
            if c + 1 < len(read) and not read[c + 1] and tags[(c + 1) * CELL - 1]:
                more.add((k, c + 1))
        wanted = sorted(more)
    for k, (_, _, tags) in todo.items():
        text = texts[k]
        out[k] = [(kind, s, e) for kind, a, b in _runs(tags[: len(text)]) for s, e in holds(kind, text, a, b)]
    return out


def find(model: Tagger, texts: list[str], every: bool = False) -> list[tuple[list, list]]:
    """For each text, the spans of the patterns, and those with the model's that overlap none of them; by kind and start."""
    bases = [base_spans(t) for t in texts]
    places = [sorted((s, e) for _, s, e in base) for base in bases]
    out = []
    for base, taken, more in zip(bases, places, tag_texts(model, texts, places, every), strict=True):
        starts, ends = np.array(taken, np.int64).reshape(-1, 2).T
        reach = np.maximum.accumulate(ends) if len(ends) else ends
        free = lambda s, e: not (i := int(np.searchsorted(starts, e))) or reach[i - 1] <= s  # noqa: B023, E731
        out.append((base, sorted(base + [x for x in more if free(x[1], x[2])])))
    return out


def written(spans: list[tuple[int, int, int]]) -> str:
    return ",".join(f"{KINDS[k]}:{s}:{e}" for k, s, e in spans)


def redacted(text: str, spans: list[tuple[int, int, int]]) -> str:
    """The text with each span (overlapping ones together) replaced by its kind in brackets."""
    out, at = [], 0
    for s, e, k in sorted((s, e, k) for k, s, e in spans):
        if s >= at:
            out += [text[at:s], f"[{KINDS[k].upper()}]"]
        at = max(at, e)
    return "".join(out) + text[at:] if out else text


def pii_spans(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", redact: bool = False) -> DataFrame:
    """A row per document: doc_id, counts and digest of the patterns' spans, all spans; with `redact`, the text without them."""
    model = docs.sparkSession.sparkContext.broadcast(train())

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for whole in batches:
            for at in range(0, whole.num_rows, 500):
                batch = whole.slice(at, 500)
                texts = batch.column(1).to_pylist()
                found = find(model.value, texts)
                counts = [pa.array([sum(x[0] == k for x in base) for base, _ in found], pa.int64()) for k in range(len(KINDS))]
                base = pa.array([hashlib.sha256(written(b).encode()).hexdigest() for b, _ in found], pa.string())
                columns = [batch.column(0), *counts, base, pa.array([written(s) for _, s in found], pa.string())]
                names = ["doc_id", *[f"n_{k}" for k in KINDS], "base_sha256", "spans"]
                if redact:
                    columns.append(pa.array([redacted(t, s) for t, (_, s) in zip(texts, found, strict=True)], pa.string()))
                    names.append("redacted")
                yield pa.record_batch(columns, names=names)

    kind = docs.schema[id_col].dataType.simpleString()
    schema = f"doc_id {kind}, " + ", ".join(f"n_{k} long" for k in KINDS) + ", base_sha256 string, spans string" + (", redacted string" if redact else "")
    return docs.select(docs[id_col].alias("doc_id"), text_of(docs, text_col).alias("_t")).mapInArrow(run, schema)


def redact_texts(docs: DataFrame, text_col: str = "text") -> DataFrame:
    """docs with personal data in its text column replaced; every other column stays. A null text stays null."""
    model = docs.sparkSession.sparkContext.broadcast(train())
    place = docs.columns.index(text_col)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for whole in batches:
            for at in range(0, whole.num_rows, 500):
                batch = whole.slice(at, 500)
                texts = batch.column(place).to_pylist()
                found = find(model.value, [t or "" for t in texts])
                new = pa.array([None if t is None else redacted(t, s) for t, (_, s) in zip(texts, found, strict=True)], pa.string())
                yield pa.RecordBatch.from_arrays([new if i == place else c for i, c in enumerate(batch.columns)], names=batch.schema.names)

    return docs.mapInArrow(run, docs.schema)
