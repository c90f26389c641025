"""Personal data: fixed patterns, and a character model that adds what they miss.

Base spans of four kinds (email, ip, card, phone) come from patterns, leftmost and without overlap within a kind, in
time linear in the text. A character-level bidirectional LSTM with a CRF over begin/inside/outside
tags, trained in numpy on generated labelled spans, adds further ones: phone numbers without the
leading plus, addresses of version 6, written-out mail addresses, numbers in other scripts' digits, and the like. Texts are cut into overlapping windows, half a
window apart. Each window is decoded; spans that touch an inner edge of their window are left to
the neighbour that holds them whole. Over the whole text, base spans stay, and of the others the
set without overlap that has the greatest total confidence is taken (weighted intervals).

Where a span begins and ends and of which kind it is, the model decides; ``sane`` only refuses what contradicts the kind's meaning
(numbers of impossible length, a card that fails Luhn, no sign of an address). A window is run if it holds a decimal digit
of one of ``SCRIPTS``, an @, or a bracketed "at"; the model has not learned spans without any of these.

Defined results: a null or empty text has no spans; positions are code points, ends exclusive;
repeated rows repeat; an empty table gives no rows.
"""

from __future__ import annotations

import random
import re
from functools import lru_cache

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T

from . import common
from .common import Texts

KINDS = ("email", "ip", "card", "phone")
WINDOW, HIDDEN, LEAST, BATCH = 96, 16, 0.8, 512
# The base patterns.
LOCAL = frozenset("ABCDEFGHIJKLMNOPQRSTUVWXYZabcdefghijklmnopqrstuvwxyz0123456789._%+-")
DOMAIN = re.compile(r"[A-Za-z0-9-]+(?:\.[A-Za-z0-9-]+)+")
DOTTED = re.compile(r"[0-9]+(?:\.[0-9]+)*")  # also without dots, so that a long number is read once
CARD = re.compile(r"[0-9](?:[\x20-]?[0-9])+")
PHONE = re.compile(r"\+[0-9][\x20().0-9-]+[0-9]")
NOT_DIGIT = re.compile(r"[^0-9]+")
# Zeros of the decimal digits that count as digits besides ASCII: Arabic, extended Arabic, Devanagari, Bengali, Thai, full-width.
SCRIPTS = (0x660, 0x6F0, 0x966, 0x9E6, 0xE50, 0xFF10)
OTHER_DIGITS = {z + k: str(k) for z in SCRIPTS for k in range(10)}
AT = r"[(\[{] ?[aA][tT] ?[)\]}]"
BEYOND = re.compile(f"[{''.join(map(chr, OTHER_DIGITS))}]|{AT}")  # anchors other than ASCII digits and @
ANCHOR = re.compile(f"[0-9@]|{BEYOND.pattern}")
MAIL_SIGN = re.compile(f"@|{AT}")


def digits(text: str) -> str:
    """The digits of a text, in ASCII."""
    return NOT_DIGIT.sub("", text if text.isascii() else text.translate(OTHER_DIGITS))


def luhn(number: str) -> bool:
    total = 0
    for k, c in enumerate(reversed(number)):
        d = ord(c) - 48
        if k % 2:
            d = 2 * d - 9 * (d > 4)
        total += d
    return total % 10 == 0


def part_fits(part: str) -> bool:
    part = part.lstrip("0")
    return len(part) < 4 and int(part or 0) <= 255


def base_spans(text: str) -> list[tuple[str, int, int]]:
    """(kind, start, end), by kind and start."""
    out = []
    after, at = 0, text.find("@")
    while at >= 0:
        if m := DOMAIN.match(text, at + 1):
            start = at
            while start > after and text[start - 1] in LOCAL:
                start -= 1
            if start < at:
                out.append(("email", start, m.end()))
                after = m.end()
                at = text.find("@", after)
                continue
        at = text.find("@", at + 1)
    for m in DOTTED.finditer(text):
        parts, start = m[0].split("."), m.start()
        for k in range(0, len(parts) - 3, 4):
            four = parts[k : k + 4]
            size = sum(map(len, four)) + 3
            if all(map(part_fits, four)):
                out.append(("ip", start, start + size))
            start += size + 1
    for m in CARD.finditer(text):
        if m.end() - m.start() >= 13 and 13 <= len(number := digits(m[0])) <= 19 and luhn(number):
            out.append(("card", m.start(), m.end()))
    for m in PHONE.finditer(text):
        if 9 <= len(digits(m[0])) <= 15:
            out.append(("phone", m.start(), m.end()))
    return out


def sane(kind: str, text: str) -> bool:
    """Whether an added span can mean what its kind says; its shape is the model's affair."""
    n = digits(text)
    if text != text.strip():
        return False
    if kind == "email":
        return MAIL_SIGN.search(text) is not None and ("." in text or "dot" in text.lower())
    if kind == "ip":
        groups = re.findall("[0-9A-Fa-f]+", text.translate(OTHER_DIGITS))
        return bool(n) and (text.count(":") >= 3 or len(groups) == 4 and all(g.isdigit() and part_fits(g) for g in groups))
    if kind == "card":
        return 13 <= len(n) <= 19 and luhn(n)
    return 9 <= len(n) <= 15


# --- labelled spans to learn from ----------------------------------------------------------------


def examples(n: int, seed: int = 11, size: int = 64) -> list[tuple[str, list[tuple[str, int, int]]]]:
    """Texts of ``size`` characters with labelled spans, and numbers that are none."""
    r = random.Random(seed)
    d = lambda k: "".join(r.choice("0123456789") for _ in range(k))
    letters = "eeeaaiioounnrrsstttdlhcmfgpbvkwyjxqz"
    word = lambda a=1, b=9: "".join(r.choice(letters) for _ in range(r.randint(a, b)))

    def script(number: str) -> str:
        zero = r.choice(SCRIPTS)
        return "".join(chr(zero + ord(c) - 48) if c.isdigit() else c for c in number)

    def card() -> str:
        body = r.choice("3456") + d(r.choice([12, 14, 14, 14, 15]))
        number = next(body + c for c in "0123456789" if luhn(body + c))
        s = r.choice(["", "", " ", "-", "  ", "."])
        return s.join(number[k : k + 4] for k in range(0, len(number), 4))

    def phone() -> str:
        a, b, c = d(3), d(3), d(4)
        return r.choice([f"+{r.randint(1, 99)} ({a}) {b}-{c}", f"+{r.randint(1, 999)} {a} {b} {c}", f"({a}) {b}-{c}", f"{a}-{b}-{c}", f"{a}.{b}.{c}", f"00{r.randint(1, 99)} {a} {b}{c}", f"0{d(2)}/{d(7)}", script(f"+{r.randint(1, 99)} {a} {b} {c}")])

    def email() -> str:
        name = r.choice([word(3, 8), f"{word(2, 6)}.{word(2, 6)}", f"{word(3, 8)}.{d(2)}", f"{word(2, 5)}_{d(3)}"])
        host = f"{word(3, 8)}{r.choice(['', d(1)])}.{r.choice(['com', 'org', 'de', 'example.com', 'net', 'fr'])}"
        spoken = host.replace(".", r.choice([" (dot) ", " [dot] ", "(dot)", " dot "]))
        return r.choice([f"{name}@{host}"] * 5 + [f"{name} @ {host}", f"{name} (at) {host}", f"{name}[at]{host}", f"{name} {r.choice(['(at)', '[at]'])} {spoken}"])

    def ip() -> str:
        four = ".".join(str(r.randint(0, 255)) for _ in range(4))
        six = ":".join("".join(r.choice("0123456789abcdef") for _ in range(r.randint(1, 4))) for _ in range(8))
        return r.choice([four] * 3 + [six])

    def other() -> str:
        return r.choice([
            lambda: d(r.randint(1, 12)), lambda: f"{d(2)}.{d(2)}.{d(4)}", lambda: f"{d(4)}-{d(2)}-{d(2)}", lambda: f"{d(1)}.{d(1)}.{d(2)}",
            lambda: f"{d(2)}:{d(2)}:{d(2)}", lambda: f"${d(3)},{d(3)}.{d(2)}", lambda: f"@{word(3, 8)}", lambda: f"({d(4)})", lambda: f"{d(3)}-{d(4)}",
            lambda: "".join(r.choice("0123456789abcdef") for _ in range(r.randint(8, 32))), lambda: f"{word()}{d(3)}", lambda: f"{d(3)} {d(2)} {d(3)}", lambda: f"{d(1)}.{d(1)}", lambda: f"#{d(5)}",
            lambda: script(d(r.randint(1, 8))), lambda: f"({r.choice(['at', 'dot', 'as', word(2, 3)])})", lambda: f"{word()} ({word(1, 2)}) {word()}", lambda: f"{d(4)} {d(4)}", lambda: f"{d(2)}-{d(3)}-{d(2)}", lambda: f"{d(3)}.{d(3)}.{d(3)}.{d(5)}", lambda: f"+{d(2)} {d(2)}", lambda: r.choice("###*** %%% $$$ &&&".split()), lambda: f"{word()}=0x{d(4)}",
        ])()

    made, out = {"email": email, "ip": ip, "card": card, "phone": phone}, []
    for _ in range(n):
        text, spans = "", []
        while len(text) < size:
            x = r.random()
            if x < 0.12:
                kind = r.choice(KINDS)
                value = made[kind]()
                if len(text) + len(value) <= size:
                    spans.append((kind, len(text), len(text) + len(value)))
                    text += value
            elif x < 0.22:
                text += other()
            else:
                w = word()
                text += r.choice([w, w, w, w.capitalize(), w.upper(), "Ä" + w])
            text += r.choice([" ", " ", " ", " ", ", ", ". ", ".\n", "\n", ": ", "; ", " | ", "!! "])
        out.append((text[:size], [s for s in spans if s[2] <= size]))
    return out


def symbols() -> np.ndarray:
    """Class of each code point below 256; all others are class 1."""
    table = np.ones(256, np.int32)
    table[ord("0") : ord("9") + 1] = 2
    for k in range(26):
        table[ord("a") + k] = table[ord("A") + k] = 4 + k
    table[[32, 9, 13]], table[10] = 3, 30
    marks = "@.-+()_%/:,;#*$&|!?'\"=[]"
    for k, c in enumerate(marks):
        table[ord(c)] = 31 + k
    return table


CLASSES, TAGS = 56, 1 + 2 * len(KINDS)


def classes(text: str) -> np.ndarray:
    points = np.frombuffer(text.encode("utf-32-le"), np.uint32)
    out = np.where(points < 256, symbols()[np.minimum(points, 255)], 1)
    if not text.isascii():
        for zero in SCRIPTS:
            out[(points >= zero) & (points < zero + 10)] = 2
    return out


class Tagger:
    """Two LSTMs, one for each direction, tag scores, and transitions between tags."""

    def __init__(self, seed: int = 5):
        g, h = np.random.default_rng(seed), HIDDEN
        self.p = {
            "x": g.normal(0, 0.3, (2, CLASSES, 4 * h)).astype(np.float32),
            "u": g.normal(0, 0.25, (2, h, 4 * h)).astype(np.float32),
            "w": g.normal(0, 0.25, (2 * h, TAGS)).astype(np.float32),
            "b": np.zeros(TAGS, np.float32),
            "t": np.zeros((TAGS, TAGS), np.float32),
        }
        self.p["x"][:, :, h : 2 * h] += 1.0  # remember at first
        self.allowed = np.ones((TAGS, TAGS), bool)  # inside only after begin or inside of the same kind
        for k in range(len(KINDS)):
            self.allowed[:, 2 + 2 * k] = False
            self.allowed[[1 + 2 * k, 2 + 2 * k], 2 + 2 * k] = True

    def states(self, idx: np.ndarray, keep: bool) -> tuple[np.ndarray, list]:
        """Both directions' states [batch, time, 2 * hidden]."""
        b, n = idx.shape
        both = np.stack([idx, idx[:, ::-1]])
        h, c = (np.zeros((2, b, HIDDEN), np.float32) for _ in range(2))
        out, tape = np.zeros((2, n, b, HIDDEN), np.float32), []
        side = np.arange(2)[:, None]
        for t in range(n):
            z = self.p["x"][side, both[:, :, t]] + h @ self.p["u"]
            s = 0.5 + 0.5 * np.tanh(0.5 * z[..., : 3 * HIDDEN])
            i, f, o, g = s[..., :HIDDEN], s[..., HIDDEN : 2 * HIDDEN], s[..., 2 * HIDDEN :], np.tanh(z[..., 3 * HIDDEN :])
            before, c = c, f * c + i * g
            tc = np.tanh(c)
            if keep:
                tape.append((h, before, s, g, tc))
            h = o * tc
            out[:, t] = h
        return np.concatenate([out[0].transpose(1, 0, 2), out[1, ::-1].transpose(1, 0, 2)], 2), tape

    def transitions(self) -> np.ndarray:
        return np.where(self.allowed, self.p["t"], -1e4).astype(np.float32)

    def marginals(self, e: np.ndarray, pairs: bool = False):
        """Tag probabilities [batch, time, tag]; with ``pairs`` also the expected transitions of each."""
        tr, (b, n, k) = self.transitions(), e.shape
        m = tr.max()
        x = np.exp(tr - m)
        start = self.allowed[0]
        alpha, beta = np.zeros_like(e), np.ones_like(e)
        top = e.max(2, keepdims=True)
        ee = np.exp(e - top)
        alpha[:, 0] = ee[:, 0] * start
        alpha[:, 0] /= alpha[:, 0].sum(1, keepdims=True)
        for t in range(1, n):
            a = (alpha[:, t - 1] @ x) * ee[:, t]
            alpha[:, t] = a / a.sum(1, keepdims=True)
        expected = np.zeros((k, k))
        for t in range(n - 2, -1, -1):
            a = (ee[:, t + 1] * beta[:, t + 1]) @ x.T
            beta[:, t] = a / a.sum(1, keepdims=True)
            if pairs:
                joint = alpha[:, t, :, None] * x * (ee[:, t + 1] * beta[:, t + 1])[:, None, :]
                expected += (joint / joint.sum((1, 2), keepdims=True)).sum(0)
        p = alpha * beta
        p /= p.sum(2, keepdims=True)
        return (p, expected) if pairs else p

    def best(self, e: np.ndarray) -> np.ndarray:
        """The best tags of each window."""
        tr, (b, n, k) = self.transitions(), e.shape
        back = np.zeros((n, b, k), np.int8)
        score = np.where(self.allowed[0], e[:, 0], -1e4)
        for t in range(1, n):
            s = score[:, :, None] + tr
            back[t] = s.argmax(1)
            score = s.max(1) + e[:, t]
        tags = np.zeros((b, n), np.int64)
        tags[:, -1] = score.argmax(1)
        for t in range(n - 1, 0, -1):
            tags[:, t - 1] = back[t][np.arange(b), tags[:, t]]
        return tags

    def emissions(self, idx: np.ndarray) -> np.ndarray:
        return self.states(idx, False)[0] @ self.p["w"] + self.p["b"]

    def gradients(self, idx: np.ndarray, tags: np.ndarray) -> dict[str, np.ndarray]:
        """Of the mean negative log likelihood of the tags."""
        (b, n), h = idx.shape, HIDDEN
        states, tape = self.states(idx, True)
        p, expected = self.marginals(states @ self.p["w"] + self.p["b"], pairs=True)
        de = p.copy()
        de[np.arange(b)[:, None], np.arange(n), tags] -= 1
        de = (de / b).astype(np.float32)
        seen = np.zeros((TAGS, TAGS))
        np.add.at(seen, (tags[:, :-1].ravel(), tags[:, 1:].ravel()), 1)
        g = {"w": states.reshape(-1, 2 * h).T @ de.reshape(-1, TAGS), "b": de.sum((0, 1)), "t": np.where(self.allowed, (expected - seen) / b, 0).astype(np.float32)}
        ds = de @ self.p["w"].T
        outer = np.stack([ds[:, :, :h], ds[:, ::-1, h:]])  # [direction, batch, time, hidden]
        both = np.stack([idx, idx[:, ::-1]])
        g["x"], g["u"] = np.zeros_like(self.p["x"]), np.zeros_like(self.p["u"])
        dh, dc = (np.zeros((2, b, h), np.float32) for _ in range(2))
        ut = self.p["u"].transpose(0, 2, 1)
        dzs = np.zeros((n, 2, b, 4 * h), np.float32)
        for t in range(n - 1, -1, -1):
            before_h, before_c, s, gg, tc = tape[t]
            i, f, o = s[..., :h], s[..., h : 2 * h], s[..., 2 * h :]
            dh = dh + outer[:, :, t]
            dc = dc + dh * o * (1 - tc * tc)
            dz = dzs[t]
            dz[..., :h] = dc * gg * i * (1 - i)
            dz[..., h : 2 * h] = dc * before_c * f * (1 - f)
            dz[..., 2 * h : 3 * h] = dh * tc * o * (1 - o)
            dz[..., 3 * h :] = dc * i * (1 - gg * gg)
            g["u"] += before_h.transpose(0, 2, 1) @ dz
            dh, dc = dz @ ut, dc * f
        one_hot = np.zeros((2, CLASSES, n * b), np.float32)
        for side in range(2):
            one_hot[side, both[side].T.ravel(), np.arange(n * b)] = 1
            g["x"][side] = one_hot[side] @ dzs[:, side].reshape(n * b, 4 * h)
        return g

    def train(self, data: list[tuple[str, list[tuple[str, int, int]]]], steps: int, batch: int = 64, rate: float = 0.02) -> None:
        x = np.stack([classes(t) for t, _ in data])
        y = np.zeros_like(x, dtype=np.int64)
        for k, (_, spans) in enumerate(data):
            for kind, a, b in spans:
                y[k, a:b] = 2 + 2 * KINDS.index(kind)
                y[k, a] -= 1
        m, v = ({k: np.zeros_like(a) for k, a in self.p.items()} for _ in range(2))
        order = np.random.default_rng(3)
        for step in range(1, steps + 1):
            at = order.integers(0, len(x), batch)
            g = self.gradients(x[at], y[at])
            norm = np.sqrt(sum(float((a * a).sum()) for a in g.values()))
            now = rate * min(1.0, 2.2 - 2.0 * step / steps)
            for k, a in g.items():
                a = a * min(1.0, 5.0 / max(norm, 1e-9))
                m[k] = 0.9 * m[k] + 0.1 * a
                v[k] = 0.999 * v[k] + 0.001 * a * a
                self.p[k] = (self.p[k] - now * (m[k] / (1 - 0.9**step)) / (np.sqrt(v[k] / (1 - 0.999**step)) + 1e-8)).astype(np.float32)


@lru_cache(maxsize=1)
def trained() -> Tagger:
    """The tagger, trained once in a process; the labelled spans and the steps are seeded."""
    tagger = Tagger()
    tagger.train(examples(4000), 450)
    return tagger


# --- whole texts ---------------------------------------------------------------------------------


def windows_of(text: str, size: int = WINDOW) -> list[int]:
    """Starts of the windows, half a window apart, that hold an anchor."""
    step, last = size // 2, max(0, len(text) - size)
    found: dict[int, None] = {}
    for m in ANCHOR.finditer(text):
        k = m.start() // step
        for j in (k - 1, k):
            if j >= 0:
                found[min(j * step, -(-last // step) * step)] = None
    return list(found)


def model_spans(texts: list[str], tagger: Tagger, least: float = LEAST) -> list[list[tuple[str, int, int, float]]]:
    """Candidates of each text: sane spans with their confidence, from all windows that hold them whole."""
    places = [(k, a) for k, text in enumerate(texts) for a in windows_of(text)]
    out: list[dict[tuple[str, int, int], float]] = [{} for _ in texts]
    coded: dict[int, np.ndarray] = {}
    for first in range(0, len(places), BATCH):
        some = places[first : first + BATCH]
        for k in {k for k, _ in some} - set(coded):
            coded[k] = classes(texts[k])
        for k in set(coded) - {k for k, _ in some}:
            del coded[k]
        idx = np.full((len(some), WINDOW), 3)
        for row, (k, a) in enumerate(some):
            part = coded[k][a : a + WINDOW]
            idx[row, : len(part)] = part
        e = tagger.emissions(idx)
        tags = tagger.best(e)
        hot = np.flatnonzero((tags > 0).any(1))
        p = tagger.marginals(e[hot]) if len(hot) else None
        for at, row in enumerate(hot.tolist()):
            k, a = some[row]
            text, row_tags, t = texts[k], tags[row].tolist(), 0
            while t < WINDOW:
                if row_tags[t] % 2 == 1:
                    kind, end = (row_tags[t] - 1) // 2, t + 1
                    while end < WINDOW and row_tags[end] == row_tags[t] + 1:
                        end += 1
                    if (t or not a) and (end < WINDOW or a + WINDOW >= len(text)) and a + end <= len(text):
                        sure = float(np.mean([p[at, j, row_tags[j]] for j in range(t, end)]))
                        name = KINDS[kind]
                        if sure >= least and sane(name, text[a + t : a + end]):
                            key = (name, a + t, a + end)
                            out[k][key] = max(sure, out[k].get(key, 0.0))
                    t = end
                else:
                    t += 1
    return [[(*key, sure) for key, sure in found.items()] for found in out]


def reconciled(base: list[tuple[str, int, int]], candidates: list[tuple[str, int, int, float]]) -> list[tuple[str, int, int]]:
    """The candidates to add: clear of all base spans, without overlap, of the greatest total confidence over the text."""
    taken = sorted((a, b) for _, a, b in base)
    starts = [a for a, _ in taken]
    reach = list(np.maximum.accumulate([b for _, b in taken])) if taken else []

    def clear(a: int, b: int) -> bool:
        import bisect

        k = bisect.bisect_left(starts, b) - 1
        return k < 0 or reach[k] <= a

    free = sorted((x for x in candidates if clear(x[1], x[2])), key=lambda x: (x[2], x[1], x[0]))
    import bisect

    ends, best = [x[2] for x in free], [0.0]
    for k, (_, a, b, sure) in enumerate(free):
        best.append(max(best[-1], best[bisect.bisect_right(ends, a, 0, k)] + sure * (b - a)))
    added, k = [], len(free)
    while k:
        kind, a, b, _ = free[k - 1]
        if best[k] > best[k - 1]:
            added.append((kind, a, b))
            k = bisect.bisect_right(ends, a, 0, k - 1)
        else:
            k -= 1
    return added


def spans_of(texts: Texts, tagger: Tagger) -> list[tuple[list[tuple[str, int, int]], list[tuple[str, int, int]]]]:
    """(base spans, added spans) of each text."""
    data = texts.data
    anchors = common.sums_by((((data >= 48) & (data <= 57)) | (data == 64)).astype(np.int64), texts.offsets)
    strings = [texts.bytes_of(i).decode() for i in range(len(texts))]
    at = [i for i, s in enumerate(strings) if anchors[i] or BEYOND.search(s)]
    strings = [strings[i] for i in at]
    base = [base_spans(s) for s in strings]
    candidates = model_spans(strings, tagger)
    out: list = [([], [])] * len(texts)
    for i, b, c in zip(at, base, candidates):
        out[i] = (b, reconciled(b, c))
    return out


def listed(spans: list[tuple[str, int, int]]) -> str:
    return ",".join(f"{k}:{a}:{b}" for k, a, b in sorted(spans, key=lambda s: (KINDS.index(s[0]), s[1], s[2])))


def personal_data(docs: DataFrame, tagger: Tagger | None = None, *, id_cols: tuple[str, ...] = ("doc_id",), text_col: str = "text") -> DataFrame:
    """id_cols, base_spans and added_spans as lists of (kind, start, end)."""
    shared = docs.sparkSession.sparkContext.broadcast(tagger or trained())
    span = T.ArrayType(T.StructType([T.StructField("kind", T.StringType()), T.StructField("start", T.LongType()), T.StructField("end", T.LongType())]))
    kind = pa.list_(pa.struct([("kind", pa.string()), ("start", pa.int64()), ("end", pa.int64())]))

    def make():
        def function(rows: pa.RecordBatch, texts: Texts) -> dict:
            found = spans_of(texts, shared.value)
            made = [[[{"kind": k, "start": a, "end": b} for k, a, b in x[j]] for x in found] for j in (0, 1)]
            return {"base_spans": pa.array(made[0], kind), "added_spans": pa.array(made[1], kind)}

        return function

    return common.by_slice(docs, list(id_cols), text_col, make, [T.StructField("base_spans", span), T.StructField("added_spans", span)])


def masked(text: str, spans: list[tuple[str, int, int]]) -> str:
    """The text with each run of overlapping spans replaced by the kind of its first span."""
    out, at = [], 0
    for kind, a, b in sorted(spans, key=lambda s: (s[1], s[2])):
        if a >= at:
            out += [text[at:a], f"<{kind.upper()}>"]
        at = max(at, b)
    return "".join([*out, text[at:]])


def without_personal_data(docs: DataFrame, tagger: Tagger | None = None, *, text_col: str = "text", length_col: str | None = None) -> DataFrame:
    """All rows and columns; spans are replaced in the text, and ``length_col`` follows where it is named."""
    shared = docs.sparkSession.sparkContext.broadcast(tagger or trained())
    place = docs.columns.index(text_col)

    def make():
        def function(rows: pa.RecordBatch, texts: Texts) -> pa.RecordBatch:
            found = spans_of(texts, shared.value)
            changed = [i for i, (a, b) in enumerate(found) if a or b]
            if not changed:
                return rows
            column = rows.column(place)
            new = column.to_pylist()
            for i in changed:
                new[i] = masked(new[i], [*found[i][0], *found[i][1]])
            arrays = list(rows.columns)
            arrays[place] = pa.array(new, column.type)
            if length_col:
                k = rows.schema.get_field_index(length_col)
                lengths = arrays[k].to_pylist()
                for i in changed:
                    lengths[i] = len(new[i])
                arrays[k] = pa.array(lengths, arrays[k].type)
            return pa.RecordBatch.from_arrays(arrays, schema=rows.schema)

        return function

    return common.rewritten(docs, text_col, make)


def op3(spark, sf_dir) -> DataFrame:
    return digest(personal_data(common.table(spark, sf_dir, "documents")))


def digest(found: DataFrame) -> DataFrame:
    """The counts of base spans, their hash, and the list of all spans."""
    rank = F.create_map(*[x for k, kind in enumerate(KINDS) for x in (F.lit(kind), F.lit(k))])

    def text(spans):
        ordered = F.array_sort(F.transform(spans, lambda s: F.struct(rank[s["kind"]].alias("r"), s["start"].alias("a"), s["end"].alias("b"), s["kind"].alias("k"))))
        return F.array_join(F.transform(ordered, lambda s: F.concat_ws(":", s["k"], s["a"].cast("string"), s["b"].cast("string"))), ",")

    def count(kind):
        return F.size(F.filter("base_spans", lambda s: s["kind"] == kind)).cast("long").alias(f"n_{kind}")

    counts = [count(kind) for kind in KINDS]
    return found.select(
        "doc_id",
        *counts,
        F.sha2(text(F.col("base_spans")), 256).alias("base_sha256"),
        text(F.concat("base_spans", "added_spans")).alias("spans"),
        F.size("added_spans").cast("long").alias("n_added"),
    )
