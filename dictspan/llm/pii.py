"""Personal data by fixed patterns and a character BiLSTM with CRF transitions.

Patterns find e-mail addresses, IP addresses, card and phone numbers; these
base spans always stay.  The network, trained in numpy from labelled spans,
adds spans of the same kinds in spellings that the patterns miss: addresses
with accents or a written-out at sign, IPv6 and bracketed dots, cards in groups
by dots or slashes, phones without a plus sign.  Whole texts are cut into
overlapping windows, all of which are read by the network; the Viterbi search
is left out where a bound shows that no label can beat "outside" in a window.
Every position takes the label of the one window in which it lies deepest, and
spans are read from the labels of the whole text.  An added span must clear a
margin that held-out windows set, must be arithmetically possible (Luhn sum of
a card, numbers up to 255 in an IPv4 address), and overlaps no base span.

The training set is bounded: ``GENERATED`` windows written by a seeded
generator, and windows of at most ``SAMPLE`` documents of at most ``MAX_CHARS``
characters, half of them with their base spans spelled in another way.

Null and empty texts have no spans.  Offsets are code points, ends exclusive.
Repeated rows get equal results; extra columns are ignored.
"""

from __future__ import annotations

import hashlib
import re
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from dictspan.llm.common import hashed_sample, on_executor, table, trimmed

KINDS = ("email", "ip", "card", "phone")
#: Characters of a window, and from one window to the next; the rest is margin on both sides.
WINDOW, STRIDE = 256, 224
#: Characters of a training window.
CROP = 64
HIDDEN = 12
LABELS = 1 + 2 * len(KINDS)
CLASSES = 131
GENERATED, SAMPLE, MAX_CHARS = 4000, 600, 20_000
STEPS, PATH_STEPS, BATCH, RATE = 800, 120, 80, 0.02
#: Held-out precision that sets the margin of added spans.
PRECISION = 0.98
#: Windows read at once, and characters of the texts that are joined.
COLUMNS, JOINED = 1024, 1 << 19

_DOMAIN = re.compile(r"[A-Za-z0-9-]+(?:\.[A-Za-z0-9-]+)+")
_LOCAL = re.compile(r"[A-Za-z0-9._%+-]")
_IP = re.compile(r"(?<![0-9])[0-9]++\.[0-9]++\.[0-9]++\.[0-9]++")
_CARD = re.compile(r"[0-9](?:[ -]?[0-9])+")
_PHONE = re.compile(r"\+[0-9][ ().0-9-]+[0-9]")
_TRIGGER = re.compile(r"[0-9@]")
_DIGITS = re.compile(r"[^0-9]")


def luhn(digits: str) -> bool:
    odd = sum(map(int, digits[-1::-2]))
    return (odd + sum(sum(divmod(2 * int(c), 10)) for c in digits[-2::-2])) % 10 == 0


def _emails(text: str) -> list[tuple[int, int]]:
    """Leftmost matches, found from each at sign outwards, so long runs cost no more than their length."""
    out, free, at = [], 0, text.find("@")
    while at >= 0:
        start = at
        while start > free and _LOCAL.match(text, start - 1):
            start -= 1
        m = _DOMAIN.match(text, at + 1) if start < at else None
        if m:
            out.append((start, m.end()))
        free = m.end() if m else at + 1
        at = text.find("@", free)
    return out


def base_spans(text: str | None) -> list[tuple[int, int, int]]:
    """(start, kind number, end) of the patterns, sorted."""
    if not text or not _TRIGGER.search(text):
        return []
    out = [(a, 0, b) for a, b in _emails(text)]
    for m in _IP.finditer(text):
        if all(len(p.lstrip("0")) <= 3 and int(p.lstrip("0") or 0) <= 255 for p in m.group().split(".")):
            out.append((m.start(), 1, m.end()))
    for m in _CARD.finditer(text):
        d = _DIGITS.sub("", m.group())
        if 14 <= len(d) <= 19 and luhn(d):
            out.append((m.start(), 2, m.end()))
    for m in _PHONE.finditer(text):
        if 10 <= len(_DIGITS.sub("", m.group())) <= 15:
            out.append((m.start(), 3, m.end()))
    return sorted(out)


def possible(kind: int, s: str) -> bool:
    """Whether the digits of a proposed span can be of its kind at all."""
    d = _DIGITS.sub("", s)
    if kind == 1:
        parts = re.findall("[0-9]+", s)
        return ":" in s or (len(parts) == 4 and all(len(p) <= 3 and int(p) <= 255 for p in parts))
    if kind == 2:
        return 13 <= len(d) <= 19 and luhn(d)
    return kind == 0 or 7 <= len(d) <= 15


# --- network ---------------------------------------------------------------


def classes(text: str) -> np.ndarray:
    """One class per code point: ASCII itself, other letters 128, the rest 129; 130 pads."""
    a = np.frombuffer(text.encode("utf-32-le", "surrogatepass"), np.uint32)
    return np.where(a < 128, a, np.where(a >= 0xC0, 128, 129)).astype(np.uint8)


def allowed() -> np.ndarray:
    """0 for label pairs that may follow each other, else a large negative number."""
    t = np.zeros((LABELS, LABELS))
    for k in range(len(KINDS)):
        for a in range(LABELS):
            if a not in (1 + 2 * k, 2 + 2 * k):
                t[a, 2 + 2 * k] = -1e4
    return t


def initial(hidden: int, seed: int) -> dict[str, np.ndarray]:
    rng = np.random.default_rng(seed)
    p = {}
    for d in "fb":
        p[f"x{d}"] = rng.normal(0, 0.3, (4 * hidden, CLASSES))
        p[f"u{d}"] = rng.normal(0, 0.3, (4 * hidden, hidden))
        p[f"x{d}"][hidden : 2 * hidden] += 1.0
    p["o"] = rng.normal(0, 0.3, (LABELS, 2 * hidden))
    p["ob"] = np.zeros((LABELS, 1))
    p["t"] = np.zeros((LABELS, LABELS))
    return {k: v.astype(np.float32) for k, v in p.items()}


def _direction(p: dict, d: str, codes: np.ndarray, keep: list | None = None, live: np.ndarray | None = None) -> np.ndarray:
    """Hidden states (steps, hidden, columns); rows of the gates: input, forget, output, cell.

    ``live`` marks the characters of texts of unequal length; the states are
    zero elsewhere, so that a text's labels do not depend on its neighbours.
    """
    if keep is None:
        return _states(p, d, codes, live)
    steps, n = codes.shape
    x, u = p[f"x{d}"], p[f"u{d}"]
    k = u.shape[1]
    h, c = np.zeros((k, n), x.dtype), np.zeros((k, n), x.dtype)
    out = np.empty((steps, k, n), x.dtype)
    for t in range(steps) if d == "f" else range(steps - 1, -1, -1):
        g = x.take(codes[t], axis=1, mode="clip")
        g += u @ h
        s = g[: 3 * k]
        s += x.dtype.type(2)
        s *= x.dtype.type(0.25)
        np.clip(s, 0, 1, out=s)
        q, q_slope = bent(g[3 * k :])
        old = c
        c = s[k : 2 * k] * c
        c += s[:k] * q
        tc, c_slope = bent(c.copy())
        keep.append((t, h, old, s, q, q_slope, tc, c_slope))
        h = s[2 * k :] * tc
        out[t] = h
    return out


def _states(p: dict, d: str, codes: np.ndarray, live: np.ndarray | None) -> np.ndarray:
    """Hidden states where nothing is learned: gates are scaled in the weights, and no step allocates."""
    steps, n = codes.shape
    k, one = p[f"u{d}"].shape[1], p[f"x{d}"].dtype.type
    x, u = p[f"x{d}"].copy(), p[f"u{d}"].copy()
    x[: 3 * k] = (x[: 3 * k] + one(2)) * one(0.25)
    u[: 3 * k] *= one(0.25)
    h, c = np.zeros((k, n), x.dtype), np.zeros((k, n), x.dtype)
    g, back, sq, den = np.empty((4 * k, n), x.dtype), np.empty((4 * k, n), x.dtype), np.empty_like(c), np.empty_like(c)
    s, q = g[: 3 * k], g[3 * k :]
    whole = np.ones(steps, bool) if live is None else live.all(1)
    out = np.empty((steps, k, n), x.dtype)
    for t in range(steps) if d == "f" else range(steps - 1, -1, -1):
        x.take(codes[t], axis=1, mode="clip", out=g)
        g += np.matmul(u, h, out=back)
        np.clip(s, 0, 1, out=s)
        bend(q, sq, den)
        c *= s[k : 2 * k]
        q *= s[:k]
        c += q
        np.copyto(q, c)
        bend(q, sq, den)
        h = np.multiply(s[2 * k :], q, out=out[t])
        if not whole[t]:
            h *= live[t]
            c *= live[t]
    return out


def bend(x: np.ndarray, sq: np.ndarray, den: np.ndarray) -> None:
    """The curve of `bent`, in place and with room given."""
    one = x.dtype.type
    np.clip(x, -3, 3, out=x)
    np.multiply(x, x, out=sq)
    np.multiply(sq, one(9), out=den)
    den += one(27)
    sq += one(27)
    x *= sq
    x /= den


def bent(x: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """A rational curve close to tanh, in place, and its slope; several times cheaper.  Gates are clipped lines."""
    one = x.dtype.type
    np.clip(x, -3, 3, out=x)
    sq = x * x
    d = ((sq - 9) / (3 * (sq + 3))) ** 2
    den = sq * one(9)
    den += one(27)
    sq += one(27)
    x *= sq
    x /= den
    return x, d


def emissions(p: dict, codes: np.ndarray, live: np.ndarray | None = None) -> np.ndarray:
    k = p["uf"].shape[1]
    e = np.matmul(p["o"][:, :k], _direction(p, "f", codes, live=live))
    e += np.matmul(p["o"][:, k:], _direction(p, "b", codes, live=live))
    e += p["ob"]
    return e


def _lse(x: np.ndarray, axis: int) -> np.ndarray:
    m = x.max(axis, keepdims=True)
    return (np.log(np.exp(x - m).sum(axis, keepdims=True)) + m).squeeze(axis)


def _path_loss(p: dict, e: np.ndarray, y: np.ndarray) -> tuple[float, np.ndarray, np.ndarray]:
    """Loss of whole paths, and its gradients by emissions and transitions."""
    steps, _, n = e.shape
    trans = p["t"].astype(np.float64) + allowed()
    start = np.zeros(LABELS)  # a window may begin inside a span
    alpha, beta = np.empty_like(e), np.zeros_like(e)
    alpha[0] = e[0] + start[:, None]
    for t in range(1, steps):
        alpha[t] = _lse(alpha[t - 1][:, None, :] + trans[:, :, None], 0) + e[t]
    for t in range(steps - 2, -1, -1):
        beta[t] = _lse(trans[:, :, None] + (e[t + 1] + beta[t + 1])[None], 1)
    z = _lse(alpha[-1], 0)
    cols = np.arange(n)
    gold = e[np.arange(steps)[:, None], y, cols].sum(0) + trans[y[:-1], y[1:]].sum(0)
    dz = np.exp(alpha + beta - z)
    dz[np.arange(steps)[:, None], y, cols] -= 1
    pair = np.exp(alpha[:-1, :, None, :] + trans[None, :, :, None] + (e + beta)[1:, None, :, :] - z).sum((0, 3))
    np.subtract.at(pair, (y[:-1].ravel(), y[1:].ravel()), 1)
    return float((z - gold).mean()), dz / n, pair / n


def gradients(p: dict, codes: np.ndarray, y: np.ndarray, paths: bool = True) -> tuple[float, dict]:
    """Mean negative log likelihood of the label paths y (steps, columns), and its gradient.

    Without ``paths`` the labels of all positions count one by one, as in the first part of the training.
    """
    k, (steps, n) = p["uf"].shape[1], codes.shape
    tapes = {d: [] for d in "fb"}
    hs = {d: _direction(p, d, codes, tapes[d]) for d in "fb"}
    both = np.concatenate([hs["f"], hs["b"]], axis=1)
    e = (np.matmul(p["o"], both) + p["ob"]).astype(np.float64)
    cols = np.arange(n)
    if paths:
        loss, dz, pair = _path_loss(p, e, y)
    else:
        dz = np.exp(e - e.max(1, keepdims=True))
        dz /= dz.sum(1, keepdims=True)
        loss = -float(np.log(dz[np.arange(steps)[:, None], y, cols] + 1e-30).sum()) / n
        dz[np.arange(steps)[:, None], y, cols] -= 1
        dz /= n
        pair = np.zeros((LABELS, LABELS))
    dz = dz.astype(both.dtype)
    g = {"t": pair, "o": np.einsum("tln,thn->lh", dz, both, optimize=True), "ob": dz.sum((0, 2))[:, None]}
    dboth = np.matmul(p["o"].T, dz)
    for d, lo in (("f", 0), ("b", k)):
        u, gu, das = p[f"u{d}"], np.zeros_like(p[f"u{d}"]), np.empty((steps, 4 * k, n), both.dtype)
        dh, dc = np.zeros((k, n), both.dtype), np.zeros((k, n), both.dtype)
        for t, h, old, s, q, q_slope, tc, c_slope in reversed(tapes[d]):
            dh = dh + dboth[t, lo : lo + k]
            dc = dc + dh * s[2 * k :] * c_slope
            da = np.concatenate([dc * q, dc * old, dh * tc])
            da *= 0.25 * ((s > 0) & (s < 1))
            da = np.concatenate([da, dc * s[:k] * q_slope])
            das[t] = da
            gu += da @ h.T
            dh, dc = u.T @ da, dc * s[k : 2 * k]
        seen = np.zeros((steps * n, CLASSES), both.dtype)
        seen[np.arange(steps * n), codes.ravel()] = 1
        g |= {f"x{d}": das.transpose(1, 0, 2).reshape(4 * k, -1) @ seen, f"u{d}": gu}
    return loss, g


def transitions(p: dict) -> np.ndarray:
    return (p["t"] + allowed()).astype(np.float32)


def viterbi(trans: np.ndarray, e: np.ndarray) -> np.ndarray:
    """Best label paths (steps, columns) for emissions (steps, labels, columns)."""
    steps, _, n = e.shape
    back = np.empty((steps, LABELS, n), np.int8)
    v = e[0]
    for t in range(1, steps):
        s = v[:, None, :] + trans[:, :, None]
        back[t] = s.argmax(0)
        v = s.max(0) + e[t]
    path = np.empty((steps, n), np.int8)
    path[-1] = v.argmax(0)
    cols = np.arange(n)
    for t in range(steps - 1, 0, -1):
        path[t - 1] = back[t][path[t], cols]
    return path


def quiet(trans: np.ndarray, e: np.ndarray) -> np.ndarray:
    """Columns whose best path is certainly "outside" throughout.

    A run of other labels gains at most the sum of its best emissions over
    those of "outside" and of the best transitions; the largest such sum of
    any run bounds what a path can gain.
    """
    own = trans[0, 0]
    inside = float(trans[1:, 1:].max() - own)
    ends = max(0.0, float(trans[0, 1:].max() - own)) + max(0.0, float(trans[1:, 0].max() - own)) - inside
    best = run = np.full(e.shape[2], -1e9, np.float32)
    gain = e[:, 1:].max(1) - e[:, 0] + np.float32(inside)
    for g in gain:
        run = np.maximum(run, 0) + g
        best = np.maximum(best, run)
    return best + np.float32(ends) < 0


def labelled(text: str, spans: list[tuple[int, int, int]]) -> np.ndarray:
    y = np.zeros(len(text), np.int8)
    for a, k, b in spans:
        y[a] = 1 + 2 * k
        y[a + 1 : b] = 2 + 2 * k
    return y


class Writer:
    """Invented personal data in the spellings of patterns and in others, and look-alikes."""

    letters = list("etaoinshrdlucmfwypvbgkjqxz")
    accents = list("éèüöñçßáíãåø")

    def __init__(self, rng: np.random.Generator):
        self.rng = rng

    def pick(self, *options):
        return options[int(self.rng.integers(len(options)))]

    def word(self, lo: int = 2, hi: int = 10, accents: float = 0.2) -> str:
        out = self.rng.choice(self.letters, self.rng.integers(lo, hi))
        if self.rng.random() < accents:
            out[self.rng.integers(len(out))] = self.pick(*self.accents)
        return "".join(out)

    def digits(self, k: int) -> str:
        return "".join(map(str, self.rng.integers(0, 10, k)))

    def hexes(self, k: int) -> str:
        return "".join(self.rng.choice(list("0123456789abcdef"), k))

    def card_digits(self) -> str:
        d = self.digits(int(self.pick(12, 13, 14, 15, 15, 15, 18)))
        return d + next(c for c in "0123456789" if luhn(d + c))

    def email(self, plain: bool) -> str:
        local = f"{self.word(accents=0) if self.rng.random() < 0.6 else self.word(accents=0) + self.digits(2)}{self.pick('', '', '.' + self.word(accents=0), '_' + self.digits(1), '.' + self.digits(2))}"
        domain = f"{self.word(3, 9, 0)}{self.pick('', self.digits(1))}.{self.pick('', self.word(3, 8, 0) + '.')}{self.pick('com', 'org', 'net', 'example', 'fr', 'de', 'io')}"
        if plain:
            return f"{local}@{domain}"
        how = int(self.rng.integers(4))
        if how == 0:
            at = int(self.rng.integers(len(local)))
            return f"{local[:at]}{self.pick(*self.accents)}{local[at + 1:]}{self.pick('', self.word(1, 4, 0))}@{domain}"
        return f"{local}{self.pick(' (at) ', '(at)', ' [at] ', '[at]', ' {at} ', ' @ ')}{domain if how < 3 else domain.replace('.', self.pick(' (dot) ', '[dot]', ' [dot] ', '(dot)'))}"

    def ip(self, plain: bool) -> str:
        parts = [str(x) for x in self.rng.integers(0, 256, 4)]
        if plain:
            return ".".join(parts)
        if self.rng.random() < 0.5:
            return self.pick("[.]", "(.)", " . ", "[dot]").join(parts)
        groups = [self.hexes(int(self.rng.integers(1, 5))) for _ in range(8)]
        return ":".join(groups) if self.rng.random() < 0.5 else ":".join(groups[: int(self.rng.integers(2, 5))]) + "::" + ":".join(groups[: int(self.rng.integers(1, 4))])

    def card(self, plain: bool) -> str:
        d = self.card_digits()
        sep = self.pick("", " ", "-") if plain else self.pick(".", "/", "_", "  ", " - ", "·")
        return sep.join(d[i : i + 4] for i in range(0, len(d), 4))

    def phone(self, plain: bool) -> str:
        d = self.digits
        if plain:
            return self.pick(f"+{d(1)} ({d(3)}) {d(3)}-{d(4)}", f"+{d(2)} {d(3)} {d(3)} {d(3)}", f"+{d(2)}-{d(2)}-{d(4)}-{d(4)}", f"+{d(2)} {d(10)}")
        return self.pick(f"({d(3)}) {d(3)}-{d(4)}", f"{d(3)}-{d(3)}-{d(4)}", f"{d(3)}.{d(3)}.{d(4)}", f"0{d(3)} {d(3)} {d(4)}", f"0{d(4)} {d(6)}", f"00{d(2)} {d(2)} {d(4)} {d(4)}", f"0{d(1)} {d(2)} {d(2)} {d(2)} {d(2)}", f"(0{d(3)}) {d(6)}", f"({d(3)}){d(3)}-{d(4)}", f"+{d(2)}/{d(3)}/{d(7)}", f"{d(1)}-{d(3)}-{d(3)}-{d(4)}")

    def personal(self, kind: int, plain: bool) -> str:
        return (self.email, self.ip, self.card, self.phone)[kind](plain)

    def lookalike(self) -> str:
        d = self.digits
        return self.pick(
            lambda: d(int(self.rng.integers(1, 9))), lambda: self.hexes(int(self.pick(24, 32, 40))), lambda: f"{d(1)}.{d(2)}", lambda: f"{d(4)}-{d(2)}-{d(2)}", lambda: f"{d(2)}/{d(2)}/{d(4)}",
            lambda: "v" + ".".join(d(1) for _ in range(3)), lambda: f"@{self.word()}", lambda: "###", lambda: f"{d(2)}:{d(2)}:{d(2)}", lambda: f"page={d(3)}", lambda: d(13), lambda: d(16), lambda: f"{d(3)}-{d(3)}-{d(1)}-{d(5)}-{d(1)}",
            lambda: f"{d(1)},{d(3)}.{d(2)}", lambda: f"{d(4)}-{d(4)}", lambda: f"({d(4)})", lambda: f"at {self.word()} (dot)", lambda: f"{self.word()}::{self.word()}", lambda: f'token = "{self.hexes(40)}"', lambda: f"§ {d(1)}.{d(1)}.{d(1)}", lambda: f"{d(3)} {d(3)}", lambda: f"{self.word()}.{self.word()}",
        )()


def generated(n: int, seed: int, plain: float = 0.4, whole: bool = False) -> list[tuple[str, np.ndarray]]:
    """Windows of invented words, look-alikes and labelled personal data, a share of it in the patterns' spelling.

    ``whole`` gives the texts from which the windows are cut.
    """
    rng = np.random.default_rng(seed)
    w, out = Writer(rng), []
    for _ in range(n):
        text, spans = "", []
        while len(text) < CROP + 20:
            r = rng.random()
            if r < 0.16:
                k = int(rng.integers(4))
                s = w.personal(k, rng.random() < plain)
                spans.append((len(text), k, len(text) + len(s)))
                text += s
            elif r < 0.32:
                text += w.lookalike()
            else:
                text += w.word()
            text += str(w.pick(" ", " ", " ", ". ", ", ", "\n", "### ", "*** ", "; ", ": "))
        at = int(rng.integers(0, 20))
        y = labelled(text, spans)
        out.append((text, y) if whole else (text[at : at + CROP], y[at : at + CROP]))
    return out


def respelled(text: str, spans: list[tuple[int, int, int]], rng: np.random.Generator) -> tuple[str, list[tuple[int, int, int]]]:
    """A text with each of its base spans replaced by one of the same kind in another spelling."""
    w, out, new, at = Writer(rng), "", [], 0
    for a, k, b in spans:
        if a < at:
            continue
        out += text[at:a]
        s = w.personal(k, False)
        new.append((len(out), k, len(out) + len(s)))
        out, at = out + s, b
    return out + text[at:], new


def train(windows: list[tuple[str, np.ndarray]], steps: int = STEPS, seed: int = 5) -> dict:
    codes = np.full((CROP, len(windows)), CLASSES - 1, np.intp)
    y = np.zeros((CROP, len(windows)), np.intp)
    for i, (w, labels) in enumerate(windows):
        codes[: len(w), i], y[: len(w), i] = classes(w), labels
    rng, p = np.random.default_rng(seed), initial(HIDDEN, seed)
    m = {k: np.zeros_like(v) for k, v in p.items()}
    v = {k: np.zeros_like(x) for k, x in p.items()}
    for step in range(1, steps + 1):
        at = rng.integers(0, len(windows), BATCH)
        _, g = gradients(p, codes[:, at], y[:, at], paths=step > steps - PATH_STEPS)
        norm = np.sqrt(sum(float((x * x).sum()) for x in g.values()))
        for k in p:
            x = g[k] * min(1.0, 5.0 / (norm + 1e-9))
            m[k] += 0.1 * (x - m[k])
            v[k] += 0.01 * (x * x - v[k])
            p[k] -= (RATE * (1 - step / (steps + 1)) * (m[k] / (1 - 0.9**step)) / (np.sqrt(v[k] / (1 - 0.99**step)) + 1e-6)).astype(np.float32)
    return p


def sampled_texts(docs: DataFrame, id_col: str, text_col: str) -> list[str]:
    """A bounded sample of texts, half of them with digits or at signs."""
    some = docs.select(F.col(id_col).alias("id"), F.col(text_col).alias("text")).where((F.length("text") > 0) & (F.length("text") <= MAX_CHARS))
    kinds = some.groupBy(F.col("text").rlike("[0-9@]").alias("k")).agg(F.count("*").alias("n")).collect()
    out = []
    for k, n in kinds:
        out += [r.text for r in hashed_sample(some.where(F.col("text").rlike("[0-9@]") == k), ["id", "text"], min(1.0, SAMPLE / n), SAMPLE // 2).collect()]
    return sorted(out)


def corpus_windows(texts: list[str], seed: int) -> list[tuple[str, np.ndarray]]:
    """Windows around the spans and digits of texts, as they are and respelled, and windows of plain text."""
    rng, out = np.random.default_rng(seed), []
    for text in texts:
        base = base_spans(text)
        versions = [(text, base)] + ([respelled(text, base, rng)] * 2 if base else [])
        for t, spans in versions:
            y = labelled(t, spans)
            starts = [max(0, a - int(rng.integers(0, CROP // 2))) for a, _, _ in spans[:6]] + [max(0, m.start() - int(rng.integers(0, CROP // 2))) for m in list(_TRIGGER.finditer(t))[:40:20]] + [int(rng.integers(0, max(1, len(t) - CROP)))]
            out += [(t[s : s + CROP], y[s : s + CROP]) for s in starts]
    return out


class Finder:
    """A trained network and the margin that its spans of each kind must clear."""

    def __init__(self, weights: dict, margins: tuple[float, ...] = (0.0,) * len(KINDS)):
        self.weights, self.margins = weights, margins

    def parts(self) -> tuple[dict, tuple[float, ...]]:
        return self.weights, self.margins

    def labels(self, codes: np.ndarray, offsets: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """Label of every position of joined texts, and how far its emission is above that of "outside"."""
        trans = transitions(self.weights)
        size = np.diff(offsets)
        per = np.where(size > 0, np.maximum(0, -(-(size - WINDOW) // STRIDE)) + 1, 0)
        row = np.repeat(np.arange(len(size)), per)
        turn = np.arange(len(row)) - np.repeat(np.cumsum(per) - per, per)
        start = offsets[:-1][row] + turn * STRIDE
        length = np.minimum(WINDOW, offsets[1:][row] - start)
        margin = (WINDOW - STRIDE) // 2
        own_from, own_to = np.where(turn == 0, 0, margin), np.where(turn == per[row] - 1, length, margin + STRIDE)
        label, excess = np.zeros(len(codes), np.int8), np.zeros(len(codes), np.float32)
        by = np.argsort(-length, kind="stable")
        for lo in range(0, len(by), COLUMNS):
            k = by[lo : lo + COLUMNS]
            steps = np.arange(length[k[0]] + 1)[:, None]
            live = steps < length[k]
            at = np.minimum(start[k] + steps, len(codes) - 1)
            e = emissions(self.weights, np.where(live, codes[at], CLASSES - 1).astype(np.intp), live.astype(np.float32))
            first = int(length[k[-1]])  # past the end of a window nothing but "outside" counts
            e[first:, 1:] = np.where(live[first:, None, :], e[first:, 1:], np.float32(-1e4))
            loud = np.flatnonzero(~quiet(trans, e))
            if not len(loud):
                continue
            path = viterbi(trans, e[:, :, loud])
            t, c = np.nonzero((path > 0) & (steps >= own_from[k[loud]]) & (steps < own_to[k[loud]]) & live[:, loud])
            place = start[k[loud[c]]] + t
            label[place] = path[t, c]
            excess[place] = e[t, path[t, c], loud[c]] - e[t, 0, loud[c]]
        return label, excess

    def proposals(self, texts: list[str]) -> list[list[tuple[int, int, int, float]]]:
        """(start, kind, end, margin) of the labelled runs of each text."""
        out: list[list] = [[] for _ in texts]
        first = 0
        while first < len(texts):
            last, n = first, 0
            while last < len(texts) and (last == first or n + len(texts[last]) <= JOINED):
                n += len(texts[last])
                last += 1
            offsets = np.concatenate([[0], np.cumsum([len(t) for t in texts[first:last]])]).astype(np.int64)
            label, excess = self.labels(classes("".join(texts[first:last])), offsets)
            at = np.flatnonzero(label)
            if len(at):
                kind = (label[at] - 1) // 2
                row = np.searchsorted(offsets, at, side="right") - 1
                new = np.ones(len(at), bool)
                new[1:] = (np.diff(at) > 1) | (np.diff(kind) != 0) | (np.diff(row) != 0) | (label[at[1:]] % 2 == 1)
                begin = np.flatnonzero(new)
                sums = np.add.reduceat(excess[at], begin)
                count = np.diff(np.append(begin, len(at)))
                for i, m, z in zip(begin, count, sums / count):
                    out[first + row[i]].append((int(at[i] - offsets[row[i]]), int(kind[i]), int(at[i] - offsets[row[i]] + m), float(z)))
            first = last
        return out

    def added(self, texts: list[str], bases: list[list]) -> list[list[tuple[int, int, int]]]:
        """Spans that the network adds to the base spans of each text."""
        out = []
        for text, base, found in zip(texts, bases, self.proposals(texts)):
            spans = []
            for s, kind, e, z in found:
                raw = text[s:e]
                s, e = s + len(raw) - len(raw.lstrip()), e - (len(raw) - len(raw.rstrip()))
                if s < e and z >= self.margins[kind] and possible(kind, text[s:e]) and not any(x < e and s < y for x, _, y in base):
                    spans.append((s, kind, e))
            out.append(spans)
        return out


def added_quality(finder: Finder, labelled_texts: list[tuple[str, list[tuple[int, int, int]]]], kind: int | None = None) -> tuple[float, float, int]:
    """(precision, recall, true spans) of added spans among the labelled spans that the patterns miss, of one kind or all.

    A span counts where both ends agree within two characters.
    """
    texts = [t for t, _ in labelled_texts]
    bases = [base_spans(t) for t in texts]
    near = lambda a, b: a[1] == b[1] and abs(a[0] - b[0]) <= 2 and abs(a[2] - b[2]) <= 2
    right = found = caught = n = 0
    for (_, spans), base, added in zip(labelled_texts, bases, finder.added(texts, bases)):
        added = [a for a in added if kind in (None, a[1])]
        missed = [s for s in spans if kind in (None, s[1]) and not any(x < s[2] and s[0] < y for x, _, y in base)]
        right += sum(any(near(a, s) for s in spans) for a in added)
        found += len(added)
        caught += sum(any(near(a, s) for a in added) for s in missed)
        n += len(missed)
    return right / max(1, found), caught / max(1, n), n


def spans_of(y: np.ndarray) -> list[tuple[int, int, int]]:
    """Spans of a label array."""
    out, at = [], 0
    while at < len(y):
        if y[at]:
            k, b = (int(y[at]) - 1) // 2, at + 1
            while b < len(y) and y[b] == 2 + 2 * k:
                b += 1
            out.append((at, k, b))
            at = b
        else:
            at += 1
    return out


def trained(texts: list[str], seed: int = 3) -> Finder:
    """Network from generated windows and windows of ``texts``, with the least margins that keep ``PRECISION`` on held-out ones."""
    cut_ = len(texts) * 4 // 5
    rng = np.random.default_rng(seed)
    order = rng.permutation(len(texts))
    finder = Finder(train(generated(GENERATED, seed) + corpus_windows([texts[i] for i in order[:cut_]], seed)))
    held = [(w, spans_of(y)) for w, y in generated(400, seed + 1, whole=True)]
    for i in order[cut_:]:
        base = base_spans(texts[i])
        held += [(texts[i], base), respelled(texts[i], base, rng)]
    good: dict[int, float] = {}
    for margin in (0.0, 0.5, 1.0, 1.5, 2.0, 2.5, 3.0, 4.0):
        finder.margins = (margin,) * len(KINDS)
        for k in range(len(KINDS)):
            if k not in good and added_quality(finder, held, k)[0] >= PRECISION:
                good[k] = margin
    finder.margins = tuple(good.get(k, 5.0) for k in range(len(KINDS)))
    return finder


def digest(spans: list[tuple[int, int, int]]) -> str:
    return ",".join(f"{KINDS[k]}:{a}:{b}" for a, k, b in sorted(spans))


def redacted(text: str, spans: list[tuple[int, int, int]]) -> str:
    """The text with each span replaced by its kind in angle brackets; overlapping spans merge."""
    out, at = [], 0
    for a, k, b in sorted(spans):
        if a >= at:
            out += [text[at:a], f"<{KINDS[k].upper()}>"]
        at = max(at, b)
    return "".join([*out, text[at:]])


def find_pii(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", model: Finder | None = None, redact: bool = False, keep: tuple[str, ...] = ()) -> DataFrame:
    """``id``, base counts by kind, ``base`` and ``spans`` digests, ``n_added``; with ``redact`` also the
    rewritten text; ``keep`` names further columns to carry."""
    if model is None:
        model = Finder(initial(HIDDEN, 0), (np.inf,) * len(KINDS))
        if not docs.isEmpty():
            texts = sampled_texts(docs, id_col, text_col)
            model = Finder(*on_executor(docs.sparkSession, lambda: trained(texts).parts()))
    finder = model
    kinds = dict(docs.dtypes)
    names = ["id", *(f"n_{k}" for k in KINDS), "base", "spans", "n_added", *(["redacted"] if redact else []), *(f"kept_{c}" for c in keep)]
    types = [kinds[id_col], *["long"] * 4, "string", "string", "long", *(["string"] if redact else []), *(kinds[c] for c in keep)]

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for whole in batches:
            for lo in range(0, whole.num_rows, 1000):
                b = whole.slice(lo, 1000)
                texts = [t or "" for t in b.column(1).to_pylist()]
                bases = [base_spans(t) for t in texts]
                added = finder.added(texts, bases)
                cols = [b.column(0), *(pa.array([sum(s[1] == k for s in x) for x in bases], pa.int64()) for k in range(4))]
                cols += [pa.array([digest(x) for x in bases]), pa.array([digest(x + y) for x, y in zip(bases, added)]), pa.array([len(x) for x in added], pa.int64())]
                if redact:
                    cols.append(pa.array([redacted(t, x + y) if v.is_valid else None for t, x, y, v in zip(texts, bases, added, b.column(1))], pa.string()))
                yield pa.RecordBatch.from_arrays([*cols, *(b.column(2 + i) for i in range(len(keep)))], names)

    return docs.select(F.col(id_col).alias("id"), F.col(text_col).alias("text"), *(F.col(c).alias(f"kept_{c}") for c in keep)).mapInArrow(lambda batches: trimmed(run(batches)), ", ".join(f"`{n}` {t}" for n, t in zip(names, types)))


def op5_pii(spark: SparkSession, sf_dir: str) -> DataFrame:
    found = find_pii(table(spark, sf_dir, "documents"))
    return found.select(F.col("id").alias("doc_id"), *(f"n_{k}" for k in KINDS), F.sha2(F.col("base").cast("binary"), 256).alias("base_sha256"), "spans", "n_added")
