"""Personal data: exact base patterns, and a character tagger that adds spans they miss.

The tagger is a bidirectional LSTM over character classes with CRF transitions, written and trained
in numpy on labelled spans (``training_windows``) and run by the ONNX runtime (``scans.py``): the base
kinds in more written forms, and secrets (keys, tokens, hashes of credentials), which no base pattern
covers. It covers whole texts: overlapping windows are decoded one by one, and each character takes its tag from
the window in which it is farthest from an edge, which gives one tagging of the text. Every test of a span asks for
a digit or an at sign, so windows no such span can reach aren't decoded: the added spans are those of decoding all.
A decoded span is added if it overlaps no base span and passes its kind's own test (digit counts, checksum, ranges; for
a secret, the run of key characters it lies in must be long and hold letters and digits).

Defined results: a null text is empty and has no span; base spans of one kind never overlap, spans
of different kinds may; the counts by kind are those of base spans, ``n_added`` and ``n_secret`` count
the tagger's; repeated rows each get a row; an empty table gives no row; further columns are ignored.
"""

from __future__ import annotations

import hashlib
import re
from collections.abc import Iterator
from functools import partial
from itertools import groupby
from operator import itemgetter

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame

from . import common, scans

KINDS = ("email", "ip", "card", "phone")
#: What the tagger marks: the base kinds, and secrets.
TAGGED = (*KINDS, "secret")
#: Characters of a training window, and of a window that is decoded and its distance to the next.
TRAIN, WINDOW, STRIDE = 96, 256, 224
HIDDEN = 14
#: Least length of a secret.
SECRET = 16

# Each pattern finds what the stated expression finds; a start inside a run that has failed fails too,
# so the looks behind only save time.
_DOMAIN = re.compile(r"[A-Za-z0-9-]+(?:\.[A-Za-z0-9-]+)+")
_IP = re.compile(r"(?<![0-9])[0-9]+\.[0-9]+\.[0-9]+\.[0-9]+")
_CARD = re.compile(r"(?<![0-9])[0-9](?:[\x20-]?[0-9])+")
_PHONE = re.compile(r"\+[0-9][\x20().0-9-]+[0-9]")
_SEED = re.compile(r"[0-9@]")
_KEY = frozenset("ABCDEFGHIJKLMNOPQRSTUVWXYZabcdefghijklmnopqrstuvwxyz0123456789_+/=-")
_LOCAL_CHARS = frozenset("ABCDEFGHIJKLMNOPQRSTUVWXYZabcdefghijklmnopqrstuvwxyz0123456789._%+-")


def luhn(digits: str) -> bool:
    total = 0
    for i, c in enumerate(reversed(digits)):
        d = ord(c) - 48
        if i % 2:
            d = 2 * d - 9 * (d > 4)
        total += d
    return total % 10 == 0


def _digits(s: str) -> str:
    return "".join(c for c in s if "0" <= c <= "9")


def _emails(text: str) -> Iterator[tuple[int, int]]:
    done, at = 0, text.find("@")
    while at >= 0:
        start = at
        while start > done and text[start - 1] in _LOCAL_CHARS:
            start -= 1
        m = _DOMAIN.match(text, at + 1) if start < at else None
        if m:
            yield start, m.end()
            done = m.end()
            at = text.find("@", done)
        else:
            at = text.find("@", at + 1)


def _valid(kind: str, s: str) -> bool:
    if kind == "ip":
        return all(len(p.lstrip("0")) < 4 and int(p) <= 255 for p in s.split("."))
    d = _digits(s)
    if kind == "card":
        return 14 <= len(d) <= 19 and luhn(d)
    return kind == "email" or 10 <= len(d) <= 15


def base_spans(text: str) -> list[tuple[str, int, int]]:
    """(kind, start, end) of the base patterns, by start and then kind."""
    found = []
    if "@" in text:
        found += [(a, 0, b) for a, b in _emails(text)]
    for no, pattern in ((1, _IP), (2, _CARD), (3, _PHONE)):
        found += [(m.start(), no, m.end()) for m in pattern.finditer(text) if _valid(KINDS[no], m.group())]
    return [(KINDS[no], a, b) for a, no, b in sorted(found)]


def digest(spans: list[tuple[str, int, int]]) -> str:
    return ",".join(f"{k}:{a}:{b}" for k, a, b in spans)


# --- the tagger ---

_OWN = "@.-_%+() \n:/,\"='"  # characters that are classes of their own
N_CLASSES = 6 + len(_OWN)
N_TAGS = 1 + 2 * len(TAGGED)  # outside; begin and inside of each kind
_TABLE = np.full(128, 1, np.int64)  # 0: beyond the text, 1: other, 2: letter, 3: capital, 4: digit, 5: not ASCII
for _c in range(128):
    _s = chr(_c)
    _TABLE[_c] = 6 + _OWN.index(_s) if _s in _OWN else 2 if _s.islower() else 3 if _s.isupper() else 4 if _s.isdigit() else 1


def classes(text: str) -> np.ndarray:
    a = np.frombuffer(text.encode("utf-32-le", "surrogatepass"), "<u4")
    return np.where(a < 128, _TABLE[np.minimum(a, 127)], 5)


def _sigmoid(x: np.ndarray) -> np.ndarray:
    return 0.5 * (1 + np.tanh(0.5 * x))


class Tagger:
    """Parameters and the forward, backward and decoding passes over (batch, time) class arrays."""

    def __init__(self, seed: int = 7, hidden: int = HIDDEN):
        rng, h = np.random.default_rng(seed), hidden
        self.h = h
        self.p = {f"{d}{n}": rng.normal(0, s, shape) for d in "fb" for n, s, shape in (("x", 0.3, (N_CLASSES, 4 * h)), ("h", 0.2, (h, 4 * h)), ("c", 0.0, (4 * h,)))}
        for d in "fb":
            self.p[d + "c"][h : 2 * h] = 1.0  # forget gates start open
        self.p |= {"o": rng.normal(0, 0.2, (2 * h, N_TAGS)), "oc": np.zeros(N_TAGS), "t": np.zeros((N_TAGS, N_TAGS))}

    def _run(self, x: np.ndarray, d: str) -> tuple[np.ndarray, list]:
        """Hidden states of one direction, in reading order, and what its gradient needs."""
        n, steps = x.shape
        h, order = self.h, range(steps) if d == "f" else range(steps - 1, -1, -1)
        table, rec = self.p[d + "x"] + self.p[d + "c"], self.p[d + "h"]
        out, saved = np.zeros((n, steps, h)), []
        hid, cell = np.zeros((n, h)), np.zeros((n, h))
        for t in order:
            z = table[x[:, t]] + hid @ rec
            gates = _sigmoid(z[:, : 3 * h])
            g = np.tanh(z[:, 3 * h :])
            before = cell
            cell = gates[:, h : 2 * h] * before + gates[:, :h] * g
            tc = np.tanh(cell)
            saved.append((t, hid, before, gates, g, tc))
            hid = gates[:, 2 * h :] * tc
            out[:, t] = hid
        return out, saved

    def emissions(self, x: np.ndarray):
        f, b = self._run(x, "f"), self._run(x, "b")
        states = np.concatenate([f[0], b[0]], axis=2)
        return states @ self.p["o"] + self.p["oc"], states, f[1], b[1]

    def _back(self, x: np.ndarray, d: str, saved: list, dout: np.ndarray, grads: dict) -> None:
        h, rec = self.h, self.p[d + "h"]
        dh, dc = np.zeros_like(saved[0][1]), np.zeros_like(saved[0][1])
        for t, hid, before, gates, g, tc in reversed(saved):
            dh = dh + dout[:, t]
            i, f, o = gates[:, :h], gates[:, h : 2 * h], gates[:, 2 * h :]
            dc = dc + dh * o * (1 - tc * tc)
            dz = np.concatenate([dc * g * i * (1 - i), dc * before * f * (1 - f), dh * tc * o * (1 - o), dc * i * (1 - g * g)], axis=1)
            np.add.at(grads[d + "x"], x[:, t], dz)
            grads[d + "c"] += dz.sum(0)
            grads[d + "h"] += hid.T @ dz
            dh, dc = dz @ rec.T, dc * f

    def loss_and_gradient(self, x: np.ndarray, y: np.ndarray) -> tuple[float, dict]:
        """Mean negative log-likelihood of the tag sequences, and its gradient."""
        e, states, fs, bs = self.emissions(x)
        n, steps, _ = e.shape
        trans = self.p["t"]
        rows = np.arange(n)

        def lse(a, axis):
            m = a.max(axis=axis, keepdims=True)
            return np.squeeze(m, axis) + np.log(np.exp(a - m).sum(axis=axis))

        alpha, beta = np.zeros_like(e), np.zeros_like(e)
        alpha[:, 0] = e[:, 0]
        for t in range(1, steps):
            alpha[:, t] = e[:, t] + lse(alpha[:, t - 1][:, :, None] + trans, 1)
        for t in range(steps - 2, -1, -1):
            beta[:, t] = lse(trans + (e[:, t + 1] + beta[:, t + 1])[:, None, :], 2)
        z = lse(alpha[:, -1], 1)
        gold = e[rows[:, None], np.arange(steps), y].sum(1) + trans[y[:, :-1], y[:, 1:]].sum(1)
        marg = np.exp(alpha + beta - z[:, None, None])
        de = marg.copy()
        de[rows[:, None], np.arange(steps), y] -= 1
        dt = np.zeros_like(trans)
        for t in range(steps - 1):
            dt += np.exp(alpha[:, t][:, :, None] + trans + (e[:, t + 1] + beta[:, t + 1])[:, None, :] - z[:, None, None]).sum(0)
        np.add.at(dt, (y[:, :-1], y[:, 1:]), -1)
        de /= n
        grads = {k: np.zeros_like(v) for k, v in self.p.items()}
        grads["t"] = dt / n
        grads["o"] = np.einsum("nth,ntk->hk", states, de)
        grads["oc"] = de.sum((0, 1))
        ds = de @ self.p["o"].T
        self._back(x, "f", fs, ds[:, :, : self.h], grads)
        self._back(x, "b", bs, ds[:, :, self.h :], grads)
        return float((z - gold).mean()), grads

    def fit(self, x: np.ndarray, y: np.ndarray, epochs: int = 6, batch: int = 64, rate: float = 0.02, seed: int = 3) -> list[float]:
        rng, m, v, step, losses = np.random.default_rng(seed), {}, {}, 0, []
        for epoch in range(epochs):
            order, total = rng.permutation(len(x)), 0.0
            for at in range(0, len(x), batch):
                i = order[at : at + batch]
                loss, grads = self.loss_and_gradient(x[i], y[i])
                total += loss * len(i)
                step += 1
                for k, g in grads.items():
                    g = np.clip(g, -5, 5)
                    m[k] = 0.9 * m.get(k, 0) + 0.1 * g
                    v[k] = 0.99 * v.get(k, 0) + 0.01 * g * g
                    self.p[k] -= rate * 0.8**epoch * (m[k] / (1 - 0.9**step)) / (np.sqrt(v[k] / (1 - 0.99**step)) + 1e-8)
            losses.append(total / len(x))
        return losses

    def light(self) -> "Tagger":
        """The same tagger for decoding: parameters of four bytes, as a graph for the ONNX runtime, and for
        numpy with features before the batch and gates scaled so that one tanh serves all (a sigmoid of x
        is half of one plus tanh of half x)."""
        out = Tagger.__new__(Tagger)
        out.h, out.p, h = self.h, {k: v.astype(np.float32) for k, v in self.p.items()}, self.h
        half = np.repeat(np.float32([0.5, 1.0]), [3 * h, h])
        out.quick = [(np.ascontiguousarray(((out.p[d + "x"] + out.p[d + "c"]) * half).T), np.ascontiguousarray((out.p[d + "h"] * half).T)) for d in "fb"]
        out.graph = scans.graph(self.p, h)
        return out

    def likelihoods(self, x: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """Emissions (time, window, tag) by the light form, and the most by which a tag leads "outside" in
        each window."""
        run = scans.session(self.graph)
        if run is None:
            e = self.by_numpy(x)
            return e.transpose(0, 2, 1), (e[:, 1:].max(axis=1) - e[:, 0]).max(axis=0)
        return run.run(None, {"x": np.ascontiguousarray(x.T), "zero": np.zeros((len(x), self.h), np.float32)})

    def by_numpy(self, x: np.ndarray) -> np.ndarray:
        """Emissions (time, tag, window) without the runtime."""
        (n, steps), h = x.shape, self.h
        at, out = np.ascontiguousarray(x.T), np.empty((x.shape[1], 2 * h, x.shape[0]), np.float32)
        for side, (table, rec) in enumerate(self.quick):
            hid, cell, z = np.zeros((h, n), np.float32), np.zeros((h, n), np.float32), np.empty((4 * h, n), np.float32)
            for t in range(steps) if side == 0 else range(steps - 1, -1, -1):
                np.take(table, at[t], axis=1, out=z, mode="clip")
                z += rec @ hid
                np.tanh(z, out=z)
                gates = z[: 3 * h]
                gates += 1
                gates *= 0.5
                cell *= gates[h : 2 * h]
                cell += gates[:h] * z[3 * h :]
                hid = np.tanh(cell)
                hid *= gates[2 * h :]
                out[t, side * h : (side + 1) * h] = hid
        return self.p["o"].T @ out + self.p["oc"][:, None]

    def decode(self, x: np.ndarray) -> np.ndarray:
        """The likeliest tag sequences. Where no other tag comes near "outside", whatever the transitions
        add, the sequence is outside throughout and isn't searched."""
        e, lead = self.likelihoods(x)
        trans, steps = self.p["t"], x.shape[1]
        gain = 2 * max(0.0, float(trans.max() - trans[0, 0]))
        some = np.flatnonzero(lead + gain >= 0)
        out = np.zeros(x.shape, np.int8)
        if not len(some):
            return out
        e = np.ascontiguousarray(e[:, some].transpose(1, 0, 2))
        best, came = e[:, 0], np.zeros((steps, len(some), N_TAGS), np.int8)
        for t in range(1, steps):
            s = best[:, :, None] + trans
            came[t] = s.argmax(1)
            best = s.max(1) + e[:, t]
        tags = np.zeros((len(some), steps), np.int8)
        tags[:, -1] = best.argmax(1)
        for t in range(steps - 1, 0, -1):
            tags[:, t - 1] = came[t][np.arange(len(some)), tags[:, t]]
        out[some] = tags
        return out


def training_windows(n: int = 2400, seed: int = 11) -> tuple[np.ndarray, np.ndarray]:
    """Labelled windows: invented text with personal data in many written forms, and with numbers
    that are none (years, prices, dates, versions, identifiers)."""
    rng = np.random.default_rng(seed)
    pick = lambda *a: a[rng.integers(len(a))]
    num = lambda k: "".join(str(d) for d in rng.integers(0, 10, k))

    def word():
        w = "".join(pick("ka", "lo", "mi", "re", "sta", "tion", "er", "un", "ing", "é", "ß", "n", "do") for _ in range(rng.integers(1, 5)))
        return w.capitalize() if rng.random() < 0.15 else w

    def text(k):
        return " ".join(word() + pick("", "", "", ",", ".", "\n") for _ in range(k))

    def card():
        d = num(pick(13, 14, 15, 15, 15))
        d += next(c for c in "0123456789" if luhn(d + c))
        sep = pick("", "", " ", "-", ".")
        return sep.join(d[i : i + 4] for i in range(0, len(d), 4))

    def host():
        return ".".join([*(word().lower() + pick("", "", num(1), "-x") for _ in range(rng.integers(1, 4))), pick("com", "org", "net", "co.uk", "de", "example")])

    def secret():
        chars = pick("0123456789abcdef", "0123456789abcdef", "0123456789ABCDEF", "ABCDEFGHIJKLMNOPQRSTUVWXYZabcdefghijklmnopqrstuvwxyz0123456789", "ABCDEFGHIJKLMNOPQRSTUVWXYZ0123456789", "ABCDEFGHIJKLMNOPQRSTUVWXYZabcdefghijklmnopqrstuvwxyz0123456789_-+/")
        return pick("", "", "", "sk-", "key_", "AK") + "".join(chars[i] for i in rng.integers(0, len(chars), rng.integers(20, 49)))

    def entity():
        kind = rng.integers(0, 8)
        if kind <= 1:
            return 1, f"{word().lower()}{pick('.', '_', '', '+')}{pick(word().lower(), num(2), num(1))}@{host()}"
        if kind == 2:
            return 2, ".".join(str(rng.integers(1, 256)) for _ in range(4))
        if kind == 3:
            return 3, card()
        if kind == 4:
            return 4, f"+{rng.integers(1, 99)}{pick(' ', '-', '.', ' (')}{num(3)}{pick(' ', '-', ') ')}{num(3)}{pick(' ', '-', '.')}{num(4)}"
        if kind == 5:
            return 4, pick(f"({num(3)}) {num(3)}-{num(4)}", f"{num(3)}-{num(3)}-{num(4)}", f"{num(3)}.{num(3)}.{num(4)}", f"({num(3)}) {num(3)} {num(4)}")
        return 5, secret()

    def lead(kind):
        """What may stand before an entity: the name of a secret, a mark, a quote."""
        if kind == 5:
            name = pick("token", "key", "api_key", "secret", "password", "auth", "access")
            return pick(name, name.upper(), name.capitalize()) + pick(' = "', "=", ": ", ' = "', ": '", ' "', " ")
        return pick("", "", "", "", "(", "<", '"', "| ")

    def tail():
        """What may stand right after an entity."""
        return pick("", "", "", "", "!!", "###", "%%%", "***", '"', ")", "$$$", " |")

    def harmless():
        return pick(num(pick(1, 2, 3, 4, 5, 6, 7, 8)), f"{rng.integers(1900, 2040)}-{rng.integers(1, 13):02d}-{rng.integers(1, 29):02d}", f"{rng.integers(0, 24)}:{num(2)}", f"{num(1)}.{num(1)}.{num(1)}", f"{num(3)}.{num(2)}", f"@{word()}", f"{num(2)}/{num(2)}/{num(4)}", f"{rng.integers(1990, 2030)}-{rng.integers(1990, 2030)}", f"{num(2)} {num(3)} {num(3)}", f"n{num(9)}", f"{num(2)}%", f"{rng.integers(1900, 2040)}-{rng.integers(1, 13):02d}-{rng.integers(1, 29):02d} {num(2)}:{num(2)}", "".join(word() for _ in range(rng.integers(3, 7))), f"{word()}-{word()}_{word()}/{word()}", f"{word().upper()}{num(3)}", f"http://{host()}/{word()}/{word()}{num(2)}", "token " + word(), "key: " + word(), f"{num(1)}.{num(1)}", f"<{word()}>")

    xs, ys = np.zeros((n, TRAIN), np.int64), np.zeros((n, TRAIN), np.int64)
    for i in range(n):
        s, tags = text(rng.integers(2, 9)) + pick(" ", " ", "\n", ": "), []
        tags = [0] * len(s)
        for _ in range(rng.integers(1, 4)):
            kind, e = entity() if rng.random() < 0.62 else (0, harmless())
            before, after = lead(kind), tail()
            gap = after + pick(" ", ". ", ", ", "\n") + text(rng.integers(1, 5)) + " "
            s += before + e + gap
            tags += [0] * len(before) + ([2 * kind - 1, *[2 * kind] * (len(e) - 1)] if kind else [0] * len(e)) + [0] * len(gap)
        at = int(rng.integers(0, max(1, len(s) - TRAIN)))
        c, t = classes(s)[at : at + TRAIN], np.array(tags)[at : at + TRAIN]
        xs[i, : len(c)], ys[i, : len(t)] = c, t
    return xs, ys


_TRAINED: list[Tagger] = []


def trained() -> Tagger:
    """The tagger of this process, trained once on fixed windows (some seconds)."""
    if not _TRAINED:
        tagger = Tagger()
        tagger.fit(*training_windows())
        _TRAINED.append(tagger.light())
    return _TRAINED[0]


def hopeful(text: str) -> list[tuple[int, int]]:
    """Ranges of characters of which a span must hold one to pass its kind's test (``added_spans``): the
    digits and at signs, and the key characters around a digit with what stands next to them."""
    out, done = [], 0
    for m in _SEED.finditer(text):
        a, b = m.span()
        if a < done:
            continue
        if text[a] != "@":
            while a > done and text[a - 1] in _KEY:
                a -= 1
            while b < len(text) and text[b] in _KEY:
                b += 1
            done = b
            a, b = max(0, a - 1), min(len(text), b + 1)
        out.append((a, b))
    return out


def _windows(size: int) -> list[int]:
    """Where the windows of a text begin."""
    return [*range(0, size - WINDOW, STRIDE), size - WINDOW] if size > WINDOW else [0]


def _owners(size: int) -> np.ndarray:
    """For each character the number of the window in which it is farthest from an edge."""
    owner, depth = np.zeros(size, np.int64), np.full(size, -1, np.int64)
    for w, s in enumerate(_windows(size)):
        n = min(WINDOW, size - s)
        inside = np.minimum(np.arange(n) + (s == 0) * WINDOW, np.arange(n)[::-1] + (s + n == size) * WINDOW)
        view = slice(s, s + n)
        better = inside > depth[view]
        owner[view][better] = w
        depth[view] = np.maximum(depth[view], inside)
    return owner


def tagged_spans(texts: list[str], tagger: Tagger, batch: int = 512, every: bool = False) -> list[list[tuple[str, int, int]]]:
    """Spans the tagger finds in each text, windows reconciled to one tagging.

    Windows are decoded that own a hopeful character, and then, as long as there are any, those a span
    runs into from a decoded one. A span with a hopeful character so is what it is if all are decoded
    (``every``); others may be missing or cut, and fail their test either way. Windows of one length
    share a batch, so what else is in it doesn't change what is read."""
    coded, owners, marks = {}, {}, {}
    jobs: set[tuple[int, int]] = set()
    for i, t in enumerate(texts):
        ranges = [(0, len(t))] if every and t else hopeful(t)
        if ranges:
            coded[i] = classes(t)
            owner = owners[i] = _owners(len(t))
            marks[i] = np.zeros(len(t), np.int8)
            for a, b in ranges:
                jobs |= {(i, w) for w in range(int(owner[a]), int(owner[b - 1]) + 1)}
    done: set[tuple[int, int]] = set()
    while jobs:
        done |= jobs
        placed = [(min(WINDOW, len(coded[i])), i, w, (w * STRIDE if w * STRIDE < len(coded[i]) - WINDOW else max(0, len(coded[i]) - WINDOW))) for i, w in jobs]
        jobs = set()
        for steps, group in groupby(sorted(placed), key=itemgetter(0)):
            group = list(group)
            for lo in range(0, len(group), batch):
                part = group[lo : lo + batch]
                tags = tagger.decode(np.stack([coded[i][s : s + steps] for _, i, _, s in part]))
                for k in np.flatnonzero(tags.any(axis=1)).tolist():
                    _, i, w, s = part[k]
                    owner = owners[i]
                    a, b = np.searchsorted(owner, [w, w + 1]).tolist()
                    own = marks[i][a:b] = tags[k, a - s : b - s]
                    if b > a and own[0] and a:
                        jobs.add((i, int(owner[a - 1])))
                    if b > a and own[-1] and b < len(owner):
                        jobs.add((i, int(owner[b])))
        jobs -= done
    spans: list[list[tuple[str, int, int]]] = [[] for _ in texts]
    for i, tags in marks.items():
        for at in np.flatnonzero(tags % 2 == 1).tolist():
            t, end = int(tags[at]), at + 1
            while end < len(tags) and tags[end] == t + 1:
                end += 1
            spans[i].append((TAGGED[t // 2], at, end))
    return spans


def whole_key(text: str, a: int, b: int) -> tuple[int, int]:
    """The longest run of key characters that a span touches, without leading marks."""
    while a > 0 and text[a - 1] in _KEY:
        a -= 1
    while b < len(text) and text[b] in _KEY:
        b += 1
    runs, at = [(a, a)], a
    while at < b:
        end = at
        while end < b and text[end] in _KEY:
            end += 1
        runs.append((at, end))
        at = end + 1
    a, b = max(runs, key=lambda r: (r[1] - r[0], -r[0]))
    while a < b and text[a] in "=+/-_":
        a += 1
    return a, b


def added_spans(text: str, base: list[tuple[str, int, int]], found: list[tuple[str, int, int]]) -> list[tuple[str, int, int]]:
    """The tagger's spans that the base lacks and that pass their kind's test; they don't overlap."""
    out: list[tuple[str, int, int]] = []
    for kind, a, b in found:
        if kind == "secret":
            a, b = whole_key(text, a, b)
        s = text[a:b]
        if kind == "secret":
            ok = len(s) >= SECRET and any(c.isalpha() for c in s) and sum(c.isdigit() for c in s) >= 2
        elif kind == "ip":
            ok = s.count(".") == 3 and all(p.isascii() and p.isdigit() for p in s.split(".")) and _valid("ip", s)
        elif kind == "email":
            ok = s.count("@") == 1 and _DOMAIN.search(s) is not None
        else:
            ok = s[-1:] in "0123456789" and s[:1] in "(+0123456789" and _valid(kind, s)
        if ok and all(b <= x or a >= y for _, x, y in (*base, *out)) and not (text[b : b + 1].isalnum() or (a and text[a - 1].isalnum())):
            out.append((kind, a, b))
    return out


def detect(texts: list[str], tagger: Tagger) -> list[tuple[list, list]]:
    """Base spans and all spans of each text."""
    base = [base_spans(t) if _SEED.search(t) else [] for t in texts]
    out = []
    for t, b, f in zip(texts, base, tagged_spans(texts, tagger)):
        more = added_spans(t, b, f)
        out.append((b, sorted([*b, *more], key=lambda s: (s[1], TAGGED.index(s[0]), s[2])) if more else b))
    return out


def redact(text: str, spans: list[tuple[str, int, int]]) -> str:
    """The text with each span, or run of overlapping spans, replaced by its kind."""
    out, at = [], 0
    for kind, a, b in spans:
        if a >= at:
            out += [text[at:a], f"[{kind.upper()}]"]
        at = max(at, b)
    return "".join([*out, text[at:]])


def _detect(batches: Iterator[pa.RecordBatch], model) -> Iterator[pa.RecordBatch]:
    tagger = model.value
    for b in common.slices(batches, "text"):
        texts = [t or "" for t in b.column(1).to_pylist()]
        found = detect(texts, tagger)
        counts = [pa.array([sum(k == kind for k, _, _ in base) for base, _ in found], pa.int64()) for kind in KINDS]
        sha = pa.array([hashlib.sha256(digest(base).encode()).hexdigest() for base, _ in found])
        yield pa.RecordBatch.from_arrays([b.column(0), *counts, sha, pa.array([digest(s) for _, s in found]), pa.array([len(s) - len(base) for base, s in found], pa.int64()), pa.array([sum(k == "secret" for k, _, _ in s) for _, s in found], pa.int64())], ["doc_id", *(f"n_{k}" for k in KINDS), "base_sha256", "spans", "n_added", "n_secret"])


def _redact(batches: Iterator[pa.RecordBatch], model, at: int) -> Iterator[pa.RecordBatch]:
    tagger = model.value
    for b in common.slices(batches, "text"):
        texts = b.column(at).to_pylist()
        found = detect([t or "" for t in texts], tagger)
        clean = [t if t is None or not s else redact(t, s) for t, (_, s) in zip(texts, found)]
        yield b.set_column(at, b.schema.field(at), pa.array(clean, b.schema.field(at).type))


def find(docs: DataFrame) -> DataFrame:
    """doc_id, counts of base spans by kind, base_sha256, spans, n_added, n_secret for each row of ``docs``."""
    model = docs.sparkSession.sparkContext.broadcast(trained())
    rows = docs.selectExpr("cast(doc_id as bigint) as doc_id", "text")
    return common.arrow_map(rows, partial(_detect, model=model), f"doc_id long, {', '.join(f'n_{k} long' for k in KINDS)}, base_sha256 string, spans string, n_added long, n_secret long")


def redacted(docs: DataFrame) -> DataFrame:
    """``docs`` with personal data in ``text`` replaced by its kind in brackets."""
    model = docs.sparkSession.sparkContext.broadcast(trained())
    schema = ", ".join(f"`{f.name}` {f.dataType.simpleString()}" for f in docs.schema)
    return common.arrow_map(docs, partial(_redact, model=model, at=docs.columns.index("text")), schema)


def query(spark, sf_dir: str) -> DataFrame:
    return find(common.table(spark, sf_dir, "documents"))
