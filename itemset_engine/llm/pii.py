"""Personal data: base patterns, and candidates that boosted trees select.

High-recall generators propose spans, which may overlap. Each span becomes a vector of format and
context features, and gradient-boosted trees score it. They are fitted on the candidates of all documents
but those kept from fitting, labelled weakly by checksum and format (``weak_label``; candidates that neither proves
are left out), and on generated examples for kinds that the documents have too few of. For each kind the threshold that
selects what is added to the base spans is set on all candidates of the documents kept from fitting.

All scans take time linear in the text: patterns are anchored where a match must have a certain character.
"""

from __future__ import annotations

import hashlib
import random
import re
import zlib
from collections import Counter
from collections.abc import Callable, Iterator
from dataclasses import dataclass, field
from functools import partial

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from .common import dropped, few_files, stored

#: Base kinds in their fixed order, with their patterns.
BASE = {
    "email": re.compile(r"[A-Za-z0-9._%+-]+@[A-Za-z0-9-]+(\.[A-Za-z0-9-]+)+"),
    "ip": re.compile(r"[0-9]+(\.[0-9]+)(\.[0-9]+)(\.[0-9]+)"),
    "card": re.compile(r"[0-9]([\x20-]?[0-9])+"),
    "phone": re.compile(r"\+[0-9][\x20().0-9-]+[0-9]"),
}
#: The same matches as the base patterns, in linear time: a run of digits that begins no address is passed as a whole.
_IP_OR_RUN = re.compile(r"[0-9]++(\.[0-9]++\.[0-9]++\.[0-9]++)?")
_DOMAIN = re.compile(r"[A-Za-z0-9-]++(?:\.[A-Za-z0-9-]++)++")
_LOCAL = frozenset("ABCDEFGHIJKLMNOPQRSTUVWXYZabcdefghijklmnopqrstuvwxyz0123456789._%+-")
#: Further kinds, proposed by loose generators (of a masked e-mail the part from its "at" on).
LOOSE = {
    "secret": re.compile(r"(?<![A-Za-z0-9_/+=-])[A-Za-z0-9_/+=-]{16,}+"),
    "iban": re.compile(r"(?<![A-Za-z0-9])[A-Z]{2}[0-9]{2}(?: ?[A-Z0-9]{4}){2,7}(?: ?[A-Z0-9]{1,3})?(?![A-Za-z0-9])"),
    "national_id": re.compile(r"(?<![0-9-])[0-9]{3}-[0-9]{2}-[0-9]{4}(?![0-9-])"),
    "local_phone": re.compile(r"(?<![0-9.+-])\(?0?[0-9]{2,4}\)?[ ./-][0-9]{3,4}[ ./-][0-9]{3,5}(?![0-9-])"),
    "masked_email": re.compile(r" ?(?:\(at\)|\[at\]| at ) ?(?:[A-Za-z0-9-]++ ?(?:\(dot\)|\[dot\]| dot ) ?[A-Za-z]{2,8})"),
    "mac": re.compile(r"(?<![0-9A-Fa-f:])(?:[0-9A-Fa-f]{2}:){5}[0-9A-Fa-f]{2}(?![0-9A-Fa-f:])"),
}
KINDS = [*BASE, *LOOSE]
_DIGIT = re.compile("[0-9]")
#: Words that announce a kind (fixed values).
CUES = {
    "secret": ("token", "key", "secret", "password", "passwd", "pwd", "bearer", "auth"),
    "iban": ("iban", "account", "konto", "bank", "cuenta", "compte"),
    "national_id": ("ssn", "social", "security", "id", "tax"),
    "local_phone": ("phone", "tel", "call", "fax", "mobile", "telefon", "contact"),
    "masked_email": ("mail", "contact", "write", "reach"),
    "mac": ("mac", "ether", "device", "hwaddr"),
}


def luhn(digits: str) -> bool:
    total = 0
    for k, c in enumerate(reversed(digits)):
        d = ord(c) - 48
        total += (d if d < 5 else d - 4.5) * 2 if k % 2 else d
    return int(total) % 10 == 0


def iban_ok(s: str) -> bool:
    s = s.replace(" ", "")
    return 15 <= len(s) <= 34 and int("".join(str(int(c, 36)) for c in s[4:] + s[:4])) % 97 == 1


def _before(text: str, low: int, at: int) -> int:
    """Where the run of an address's first part that ends at ``at`` begins, not before ``low``."""
    while at > low and text[at - 1] in _LOCAL:
        at -= 1
    return at


def emails(text: str) -> list[tuple[int, int]]:
    """Matches of the base pattern, found from each ``@`` outwards."""
    out, end, at = [], 0, text.find("@")
    while at >= 0:
        start = _before(text, end, at)
        if start < at and (m := _DOMAIN.match(text, at + 1)):
            end = m.end()
            out.append((start, end))
        at = text.find("@", at + 1)
    return out


def base_spans(text: str) -> list[tuple[int, int, int]]:
    """``(start, kind index, end)`` of all base spans, in code points, in order."""
    out = [(a, 0, b) for a, b in emails(text)]
    if _DIGIT.search(text):
        if "." in text:
            for m in _IP_OR_RUN.finditer(text):
                if m[1] is not None and all(len(q := p.lstrip("0")) <= 3 and int(q or 0) <= 255 for p in m[0].split(".")):
                    out.append((m.start(), 1, m.end()))
        for m in BASE["card"].finditer(text):
            if m.end() - m.start() >= 14:
                digits = m[0].replace(" ", "").replace("-", "")
                if 14 <= len(digits) <= 19 and luhn(digits):
                    out.append((m.start(), 2, m.end()))
        if "+" in text:
            out += [(m.start(), 3, m.end()) for m in BASE["phone"].finditer(text) if 10 <= sum(c.isdigit() for c in m[0]) <= 15]
    return sorted(out)


def candidates(text: str) -> list[tuple[int, int, int]]:
    """Spans that the loose generators propose; they may overlap each other and base spans."""
    out = []
    has_digit = _DIGIT.search(text) is not None
    for k, (name, pattern) in enumerate(LOOSE.items(), len(BASE)):
        if name == "masked_email":
            if "dot" in text and "at" in text:
                end = 0
                for m in pattern.finditer(text):
                    start = _before(text, end, m.start())
                    if start < m.start():
                        end = m.end()
                        out.append((start, k, end))
        elif has_digit and (name != "mac" or ":" in text):
            out += [(m.start(), k, m.end()) for m in pattern.finditer(text)]
    return out


def span_features(text: str, start: int, kind: int, end: int) -> list[float]:
    s = text[start:end]
    before, after = text[max(0, start - 40) : start], text[end : end + 12]
    n = len(s)
    freq = Counter(s)
    among = lambda chars: sum(c for x, c in freq.items() if x in chars)
    digits = among(_DIGITS)
    upper, lower = (sum(c for x, c in freq.items() if getattr(x, test)()) for test in ("isupper", "islower"))
    entropy = -sum(v / n * np.log2(v / n) for v in freq.values())
    code = np.frombuffer(s.encode("utf-32-le", "surrogatepass"), np.uint32)
    numeral = (code >= 48) & (code < 58)
    turns = int((numeral[1:] != numeral[:-1]).sum())
    runs = int(numeral[0]) + int((numeral[1:] & ~numeral[:-1]).sum())
    near = re.findall(r"[a-z]+", before.lower())[-3:]
    cue = {name: any(w in near for w in words) for name, words in CUES.items()}
    name = KINDS[kind]
    check = iban_ok(s) if name == "iban" else 0
    return [
        kind, n, digits / n, upper / n, lower / n, among(_HEX) / n, entropy, entropy / max(np.log2(n), 1), turns / n, len(freq) / n,
        sum(c for x, c in freq.items() if not x.isalnum()) / n, freq["-"], freq[" "], freq["/"], freq["."], s[:1].isupper(), s[:1] == "0", s[:1] == "(",
        check, cue[name], sum(cue.values()), before[-1:] in "\"'`", before.rstrip(" \"'`")[-1:] in ":=" and before != "", after[:1] in "\"'`", before[-1:].isalnum(), after[:1].isalnum(), len(re.findall("[0-9]+", before)) > 3, runs,
    ]


_DIGITS, _HEX = frozenset("0123456789"), frozenset("0123456789abcdefABCDEF")
#: Formats of issued secrets, and endings of masked addresses (fixed values).
_ISSUED = re.compile(r"(?:sk-|sk_live_|ghp_|gho_|xox[bap]-|AKIA|AIza|glpat-)[A-Za-z0-9_-]{12,}|[0-9a-f]{32}|[0-9a-f]{40}|[0-9a-f]{64}")
_ENDINGS = frozenset("com org net edu gov info io de fr es uk nl it".split())


def weak_label(text: str, start: int, kind: int, end: int) -> int | None:
    """1 or 0 if checksum, format or an announcing word prove or rule out a candidate; else None."""
    s, name = text[start:end], KINDS[kind]
    announced = any(w in CUES[name] for w in re.findall(r"[a-z]+", text[max(0, start - 40) : start].lower())[-2:])
    if name == "secret":
        some = {"d" if c.isdigit() else "a" if c.isalpha() else "o" for c in s}
        if _ISSUED.fullmatch(s):
            return int({"d", "a"} <= some)
        if some <= {"d"} or some <= {"a"} or some <= {"o"} or len(set(s)) * 3 < min(len(s), 60):
            return 0
        return 0 if all(w.isalpha() or w.isdigit() for w in re.split("[_/+=-]+", s) if w) else 1 if announced else None
    if name == "iban":
        return int(iban_ok(s))
    if name == "national_id":
        area, group, serial = s.split("-")
        return int(announced) if area not in ("000", "666") and area < "900" and group != "00" and serial != "0000" else 0
    if name == "local_phone":
        digits = sum(c.isdigit() for c in s)
        return 0 if not 9 <= digits <= 12 else 1 if announced else 0 if re.fullmatch("[0-9 ]+", s) else None
    if name == "masked_email":
        return int(re.split(r"[^A-Za-z]+", s)[-1].lower() in _ENDINGS) if "(" in s or "[" in s else int(announced and s.rsplit(" ", 1)[-1].lower() in _ENDINGS)
    octets = s.split(":")  # mac: times and counts have decimal parts alone
    return 1 if any(c.isalpha() for c in s) else 1 if announced else 0 if all(int(x) < 60 for x in octets) else None


#: Scores are sums of whole numbers of ``1 / UNIT`` on the logit scale, so that sums over any parts of the rows are the same to the last bit.
UNIT, LIMIT = 4096, 16 * 4096
_P = 1 / (1 + np.exp(-np.arange(-LIMIT, LIMIT + 1) / UNIT))
#: Scores that fall into one step of so many units are equal; thresholds are set among at most 2 * LIMIT / STEP of them a kind.
STEP = 16
#: Weights, gradients and curvatures are whole numbers of ``1 / GRAIN``.
GRAIN = 2.0**36
BINS = 32


def _keys(v: np.ndarray) -> np.ndarray:
    """Values (not negative) by their leading bits as 32-bit floats, 256 steps an octave."""
    return (v.astype(np.float32) + np.float32(0)).view(np.uint32) >> 15


def _key_weights(x: np.ndarray, weight: np.ndarray) -> list[tuple[int, int, int]]:
    """``(feature, key, weight)`` of each feature's values."""
    out = []
    for f in range(x.shape[1]):
        keys, at = np.unique(_keys(x[:, f]), return_inverse=True)
        out += [(f, k, int(w)) for k, w in zip(keys.tolist(), np.bincount(at, weight, len(keys)).tolist(), strict=True)]
    return out


def _cuts(found: list[tuple[int, int, int]]) -> list[np.ndarray]:
    """Of each feature, the ends of the steps in which its weight reaches a 32nd, two and so on of the whole."""
    out = []
    for f in range(N_FEATURES):
        by = Counter()
        for g, key, w in found:
            if g == f:
                by[key] += w
        keys = np.array(sorted(by), np.int64)
        total = np.cumsum([by[k] for k in keys.tolist()])
        at = np.searchsorted(total, [int(total[-1]) * q // BINS for q in range(1, BINS)]) if len(keys) else []
        out.append(np.unique(((keys[at] + 1 << 15) - 1).astype(np.uint32).view(np.float32)).astype(float) if len(keys) else np.zeros(0))
    return out


def _places(bins: np.ndarray, feature: np.ndarray, cut: np.ndarray, levels: int) -> np.ndarray:
    """Which node of the level below ``levels`` splits each row reaches; ``bins`` has a row a feature."""
    at = np.zeros(bins.shape[1], np.uint8)
    for d in range(levels):
        low = np.zeros(len(at), bool)
        for k in range(1 << d):
            node = (1 << d) - 1 + k
            low |= (at == k) & (bins[feature[node]] <= cut[node])
        at = 2 * at + ~low
    return at


def _mass(bins: np.ndarray, y: np.ndarray, weight: np.ndarray) -> np.ndarray:
    return np.array([weight[y].sum(), weight.sum()])


@dataclass
class Boosted:
    """Gradient-boosted regression trees on the log loss; splits among quantiles of each feature.

    Trees have ``2 ** depth - 1`` splits, level by level; where a node is not split, all rows go to its low side. A level needs of the rows
    only sums by node, feature and bin, which rows on the driver and in Spark's tasks give alike.
    """

    depth: int = 3
    rounds: int = 60
    rate: float = 0.2
    base: int = 0
    cuts: list[np.ndarray] = field(default_factory=list)
    feature: np.ndarray | None = None
    cut: np.ndarray | None = None
    step: np.ndarray | None = None
    leaf: np.ndarray | None = None
    thresholds: dict[int, float] = field(default_factory=dict)
    report: dict[int, tuple[int, float, float]] = field(default_factory=dict)

    def fit(self, x: np.ndarray, y: np.ndarray) -> "Boosted":
        weight = np.full(len(y), GRAIN)
        self.cuts = _cuts(_key_weights(x, weight))
        rows = (self.binned(x), y.astype(bool), weight)
        return self.grow(lambda work: work(*rows))

    def binned(self, x: np.ndarray) -> np.ndarray:
        return np.stack([np.searchsorted(c, x[:, f], side="left").astype(np.uint8) for f, c in enumerate(self.cuts)])

    def grow(self, total: Callable[[Callable[..., np.ndarray]], np.ndarray]) -> "Boosted":
        """Fit to rows of which ``total(work)`` tells the sum of ``work(bins, labels, weights)`` over any blocks."""
        ones, every = total(_mass)
        p = float(np.clip(ones / max(1.0, every), 1e-3, 1 - 1e-3))
        self.base = round(float(np.log(p / (1 - p))) * UNIT)
        nodes = (1 << self.depth) - 1
        self.feature, self.cut = np.zeros((self.rounds, nodes), np.int64), np.full((self.rounds, nodes), np.inf)
        self.step, self.leaf = np.full((self.rounds, nodes), 255, np.uint8), np.zeros((self.rounds, nodes + 1), np.int64)
        for t in range(self.rounds):
            for d in range(self.depth):
                self._split(t, d, total(partial(_sums, self.depth, self.base, self.feature[: t + 1], self.step[: t + 1], self.leaf[:t], d)))
        return self

    def _split(self, t: int, d: int, sums: np.ndarray) -> None:
        n = 1 << d
        g, h = (sums[:-n] / GRAIN).reshape(2, N_FEATURES, n, BINS)
        value = lambda a, b: int(np.rint(self.rate * a / (b + 1.0) * UNIT))
        for k in range(n):
            node, up = n - 1 + k, (n - 2 + k) // 2
            whole_g, whole_h = g[0, k].sum(), h[0, k].sum()
            low_g, low_h = whole_g, whole_h
            if sums[len(sums) - n + k] >= 20 * GRAIN and (d == 0 or self.step[t, up] < 255):
                gs, hs = np.cumsum(g[:, k], 1), np.cumsum(h[:, k], 1)
                gain = gs**2 / (hs + 1) + (whole_g - gs) ** 2 / (whole_h - hs + 1) - whole_g**2 / (whole_h + 1)
                gain[np.arange(BINS)[None, :] >= np.array([len(c) for c in self.cuts])[:, None]] = -1
                f, at = np.unravel_index(int(gain.argmax()), gain.shape)
                if gain[f, at] >= 1e-3:
                    self.feature[t, node], self.step[t, node], self.cut[t, node] = f, at, self.cuts[f][at]
                    low_g, low_h = gs[f, at], hs[f, at]
            if d == self.depth - 1:
                self.leaf[t, 2 * k], self.leaf[t, 2 * k + 1] = value(low_g, low_h), value(whole_g - low_g, whole_h - low_h)

    def units(self, x: np.ndarray) -> np.ndarray:
        """Scores on the logit scale, in whole steps."""
        out, trees = np.empty(len(x), np.int64), np.arange(len(self.leaf))
        for first in range(0, len(x), 1000):
            low = x[first : first + 1000][:, self.feature] <= self.cut
            at = np.zeros(low.shape[:2], np.int64)
            for d in range(self.depth):
                at = 2 * at + ~np.take_along_axis(low, ((1 << d) - 1 + at)[:, :, None], 2)[:, :, 0]
            out[first : first + 1000] = self.base + self.leaf[trees, at].sum(1)
        return _stepped(out)

    def score(self, x: np.ndarray) -> np.ndarray:
        return _P[self.units(x) + LIMIT]

    def calibrate(self, x: np.ndarray, y: np.ndarray, precision: float = 0.98) -> "Boosted":
        """``calibrate_counts`` from examples kept from fitting."""
        counts = Counter(zip(x[:, 0].astype(int).tolist(), self.units(x).tolist(), (y > 0).tolist(), strict=True))
        return self.calibrate_counts(counts, precision)

    def calibrate_counts(self, counts: dict[tuple[int, int, bool], int], precision: float = 0.98) -> "Boosted":
        """For each kind, the lowest threshold with this precision, midway to the next lower score, from the examples of each ``(kind, score's units, label)``.

        ``report`` has ``(examples, precision, recall)`` of each kind there; a kind without such a threshold selects nothing.
        """
        for kind in sorted({k for k, _, _ in counts}):
            units = np.array(sorted({u for k, u, _ in counts if k == kind}, reverse=True))
            ones, zeros = (np.array([counts.get((kind, u, label), 0) for u in units.tolist()]) for label in (True, False))
            ranked, true, taken = _P[units + LIMIT], np.cumsum(ones), np.cumsum(ones + zeros)
            ok = np.flatnonzero(true / taken >= precision)
            at = int(ok[-1]) if len(ok) else -1
            below = (ranked[at + 1] if at + 1 < len(ranked) else min(0.5, ranked[at])) if len(ok) else 1.0
            self.thresholds[kind] = float((ranked[at] + below) / 2) if len(ok) else 1.0
            self.report[kind] = (int(taken[-1]), float(true[at] / taken[at]) if len(ok) else 1.0, float(true[at] / max(1, true[-1])) if len(ok) else 0.0)
        return self

    def selects(self, x: np.ndarray, score: np.ndarray | None = None) -> np.ndarray:
        return (self.score(x) if score is None else score) >= np.array([self.thresholds.get(int(k), 1.0) for k in x[:, 0]])


def _stepped(units: np.ndarray) -> np.ndarray:
    return np.clip(units, -LIMIT, LIMIT) // STEP * STEP


def _reached(depth: int, base: int, feature: np.ndarray, step: np.ndarray, leaf: np.ndarray, bins: np.ndarray) -> np.ndarray:
    """Units of binned rows by the trees that have leaves."""
    out = np.full(bins.shape[1], base, np.int64)
    for t in range(len(leaf)):
        out += leaf[t][_places(bins, feature[t], step[t], depth)]
    return out


def _sums(depth: int, base: int, feature: np.ndarray, step: np.ndarray, leaf: np.ndarray, level: int, bins: np.ndarray, y: np.ndarray, weight: np.ndarray) -> np.ndarray:
    """Gradients and curvatures by feature, node of ``level`` of the last tree and bin, then the nodes' weights; whole numbers below 2 ** 53."""
    p = _P[np.clip(_reached(depth, base, feature, step, leaf, bins), -LIMIT, LIMIT) + LIMIT]
    at = _places(bins, feature[-1], step[-1], level).astype(np.int64)
    n = 1 << level
    parts = [np.bincount(at * BINS + bins[f], v, n * BINS) for v in (np.rint((y - p) * weight), np.rint(p * (1 - p) * weight)) for f in range(len(bins))]
    return np.concatenate([*parts, np.bincount(at, weight, n)])


def _examples(seed: int, count: int) -> tuple[np.ndarray, np.ndarray]:
    """Generated candidates: ``count`` texts for each kind, half with a valid item in context, half with a look-alike."""
    r = random.Random(seed)
    pick = lambda chars, n: "".join(r.choice(chars) for _ in range(n))
    dig, low, alnum, hexa = "0123456789", "abcdefghijklmnopqrstuvwxyz", "ABCDEFGHJKLMNPQRSTUVWXYZabcdefghijkmnpqrstuvwxyz0123456789", "0123456789abcdef"
    word = lambda: pick("etaoinshrdlu", r.randint(2, 9))

    def iban(valid: bool) -> str:
        body, land = pick(dig, r.choice((14, 16, 18, 20))), r.choice(("DE", "FR", "ES", "GB", "NL"))
        check = 98 - int("".join(str(int(c, 36)) for c in body + land + "00")) % 97
        out = f"{land}{check if valid else (check + r.randint(1, 90)) % 97:02d}{body}"
        return " ".join(out[k : k + 4] for k in range(0, len(out), 4)) if r.random() < 0.5 else out

    good = {
        "secret": lambda: r.choice((lambda: pick(hexa, r.choice((32, 40, 64))), lambda: pick(alnum, r.randint(20, 48)), lambda: r.choice(("sk-", "ghp_", "AKIA", "xoxb-")) + pick(alnum, r.randint(16, 36))))(),
        "iban": lambda: iban(True),
        "national_id": lambda: f"{r.randint(100, 772)}-{r.randint(10, 99)}-{r.randint(1000, 9999)}",
        "local_phone": lambda: r.choice(("({}) {}-{}", "{}-{}-{}", "0{} {} {}", "{}.{}.{}", "{}/{}-{}")).format(pick(dig, 3), pick(dig, 3), pick(dig, 4)),
        "masked_email": lambda: r.choice(("{} (at) {} (dot) {}", "{}[at]{}[dot]{}", "{} at {} dot {}")).format(pick(low, r.randint(3, 9)), pick(low, r.randint(3, 9)), r.choice(("com", "org", "net"))),
        "mac": lambda: ":".join(pick(hexa, 2) for _ in range(6)),
    }
    bad = {
        "secret": lambda: r.choice((lambda: "-".join(word() for _ in range(r.randint(3, 6))) + r.choice(("", "-2")), lambda: "=" * r.randint(16, 40), lambda: "/".join(word() for _ in range(4)) + "/" + pick(dig, 2), lambda: pick(dig, r.randint(16, 22)), lambda: "".join(word() for _ in range(4)) + pick(dig, r.randint(0, 1)), lambda: "_" * 20))(),
        "iban": lambda: iban(False),
        "national_id": lambda: f"{r.choice(('000', '666', '999'))}-{r.randint(10, 99)}-{r.randint(1000, 9999)}",
        "local_phone": lambda: r.choice(("{}-{}-{}", "{}/{}/{}", "{} {} {}")).format(r.randint(10, 2030), pick(dig, 3), pick(dig, r.randint(3, 5))),
        "masked_email": lambda: f"{word()} at {word()} dot {word()[:6]}",
        "mac": lambda: ":".join(f"{r.randint(0, 59):02d}" for _ in range(6)),
    }
    xs, ys = [], []
    for name in LOOSE:
        for k in range(count):
            y = k % 2
            lead = [word() for _ in range(r.randint(2, 8))]
            if r.random() < (0.85 if y else 0.02):
                lead.append(r.choice(CUES[name]) + r.choice((":", "", " =", " is")))
            quote = r.choice(("", "", '"')) if name == "secret" else ""
            text = f"{' '.join(lead)} {quote}{(good if y else bad)[name]()}{quote} {' '.join(word() for _ in range(4))}"
            for start, kind, end in candidates(text):
                if KINDS[kind] == name:
                    xs.append(span_features(text, start, kind, end))
                    ys.append(y)
    return np.array(xs, float), np.array(ys, float)


def labelled(docs: DataFrame) -> DataFrame:
    """``(kind, label, held, mark, x)``: every candidate of ``docs`` with a weak label, whether it is kept from fitting, a hash, and its features.

    Whole texts are searched; repeated rows count once.
    """

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            out = []
            for doc, text in zip(batch.column(0).to_pylist(), batch.column(1).to_pylist(), strict=True):
                for start, kind, end in candidates(text):
                    label = weak_label(text, start, kind, end)
                    if label is not None:
                        mark = zlib.crc32(f"{doc}:{start}:{kind}".encode())
                        out.append((kind, label, zlib.crc32(str(doc).encode()) % 5 == 0, mark, np.array(span_features(text, start, kind, end)).tobytes()))
            cols = list(zip(*out, strict=True)) or [()] * 5
            yield pa.RecordBatch.from_arrays([pa.array(c, t) for c, t in zip(cols, (pa.int32(), pa.int32(), pa.bool_(), pa.int64(), pa.binary()), strict=True)], ["kind", "label", "held", "mark", "x"])

    return docs.where(F.col("text").isNotNull()).select("doc_id", "text").mapInArrow(run, "kind int, label int, held boolean, mark long, x binary").distinct()


def corpus_examples(docs: DataFrame, sample_docs: int = 20_000, per_kind: int = 4_000) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """``(features, weak labels, whether held out)`` of some candidates, to look at: ``train`` takes all of them instead.

    They come from about ``sample_docs`` documents, those with the lowest hash of the id; of each kind, label and part about ``per_kind``, those with
    the lowest hash, are taken. What comes to the driver is bounded by these parameters, however often a document or a candidate is repeated.
    """
    share = min(1.0, sample_docs / max(1, docs.count()))
    found = stored(labelled(docs.where(F.pmod(F.xxhash64("doc_id"), F.lit(1 << 40)) < F.lit(int(share * (1 << 40))))), "pii-candidates")
    group = ["kind", "label", "held"]
    sizes = found.groupBy(*group).agg(F.count("*").alias("n"))  # two rows a kind and part
    chosen = found.join(F.broadcast(sizes), group).where(F.col("mark") * F.col("n") <= F.lit(per_kind << 32)).limit(8 * len(LOOSE) * per_kind).collect()
    got = [(r.kind, r.label, r.held, r.x) for r in chosen]
    dropped(found)
    got.sort()
    x = np.stack([np.frombuffer(r[3]) for r in got]) if got else np.zeros((0, N_FEATURES))
    return x, np.array([r[1] for r in got], float), np.array([r[2] for r in got], bool)


N_FEATURES = 28
#: What all candidates of one kind and label weigh at most in the fit together, in candidates.
KIND_WEIGHT = 4_000
#: Candidates to fit on are summed on the driver up to this many (28 bytes each), else in Spark's tasks, a job for each level of each tree.
LOCAL_ROWS = 500_000


def train(examples: int = 800, seed: int = 11, docs: DataFrame | None = None, rounds: int = 60) -> Boosted:
    """Trees fitted on all weakly labelled candidates of ``docs`` and, for kinds or labels with fewer than ``examples`` / 2 of them, on generated ones.

    All candidates of four fifths of the ids are fitted on, those of a kind and label with a common weight; thresholds come from all of the rest.
    """
    parts = [_examples(seed, examples), _examples(seed + 1, examples)]  # to fit, to calibrate
    model = Boosted(rounds=rounds)
    if docs is None:
        return model.fit(*parts[0]).calibrate(*parts[1])
    found = stored(few_files(labelled(docs)), "pii-candidates")
    n = {(r.held, r.kind, r.label): r["count"] for r in found.groupBy("held", "kind", "label").count().collect()}
    scale = np.zeros((len(KINDS), 2))
    for part, (gx, gy) in enumerate(parts):
        lacking = np.ones(len(gy), bool)
        for kind in range(len(BASE), len(KINDS)):
            for label in (0, 1):
                have = n.get((part == 1, kind, label), 0)
                if have >= examples // 2 // (1 if part == 0 else 4):
                    lacking &= (gx[:, 0] != kind) | (gy != label)
                if part == 0:
                    scale[kind, label] = np.rint(min(1.0, KIND_WEIGHT / max(1, have)) * GRAIN)
        parts[part] = gx[lacking], gy[lacking]
    (x, y), (held_x, held_y) = parts

    def keys(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            if batch.num_rows:
                kind, label, values = _columns(batch)
                yield pa.RecordBatch.from_arrays([pa.array(c, pa.int64()) for c in zip(*_key_weights(values, scale[kind, label]), strict=True)], ["feature", "key", "weight"])

    own = _key_weights(x, np.full(len(y), GRAIN)) if len(y) else []
    rows = found.where("not held").select("kind", "label", "x").mapInArrow(keys, "feature long, key long, weight long")
    model.cuts = _cuts(own + [tuple(r) for r in rows.groupBy("feature", "key").agg(F.sum("weight").alias("weight")).collect()])

    def pack(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            if batch.num_rows:
                kind, label, values = _columns(batch)
                yield pa.RecordBatch.from_arrays([pa.array([c.astype(np.uint8).tobytes()], pa.binary()) for c in (kind, label, model.binned(values))], ["kinds", "labels", "bins"])

    blocks = "kinds binary, labels binary, bins binary"
    fitted = stored(found.where("not held").select("kind", "label", "x").mapInArrow(pack, blocks), "pii-fitted")
    mine = [(model.binned(x), y > 0, np.full(len(y), GRAIN))] if len(y) else []
    if sum(v for (held, _, _), v in n.items() if not held) <= LOCAL_ROWS:
        mine += [_block(r, scale) for r in fitted.collect()]
        model.grow(lambda work: sum(work(*b) for b in mine))
    else:
        model.grow(lambda work: sum(work(*b) for b in mine) + _total(fitted, scale, work))

    def graded(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            if batch.num_rows:
                kind, label, values = _columns(batch)
                got = Counter(zip(kind.tolist(), model.units(values).tolist(), label.tolist(), strict=True))
                yield pa.RecordBatch.from_arrays([pa.array(c, pa.int64()) for c in (*zip(*got, strict=True), list(got.values()))], ["kind", "units", "label", "n"])

    rest = found.where("held").select("kind", "label", "x").mapInArrow(graded, "kind long, units long, label long, n long")
    counts = Counter({(r.kind, r.units, r.label == 1): r.n for r in rest.groupBy("kind", "units", "label").agg(F.sum("n").alias("n")).collect()})
    if len(held_y):
        counts.update(zip(held_x[:, 0].astype(int).tolist(), model.units(held_x).tolist(), (held_y > 0).tolist(), strict=True))
    dropped(found)
    dropped(fitted)
    return model.calibrate_counts(counts)


def _columns(batch: pa.RecordBatch) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Kinds, labels and features of labelled candidates."""
    return batch.column(0).to_numpy(), batch.column(1).to_numpy(), np.frombuffer(b"".join(batch.column(2).to_pylist())).reshape(batch.num_rows, N_FEATURES)


def _block(row, scale: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Bins, labels and weights of packed candidates."""
    kind, label = (np.frombuffer(v, np.uint8) for v in (row["kinds"], row["labels"]))
    return np.frombuffer(row["bins"], np.uint8).reshape(N_FEATURES, -1), label > 0, scale[kind, label]


def _total(blocks: DataFrame, scale: np.ndarray, work: Callable[..., np.ndarray]) -> np.ndarray:
    """The sum of ``work`` over the packed candidates of all ``blocks``, summed once a task."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        out = None
        for batch in batches:
            for row in batch.to_pylist():
                own = work(*_block(row, scale))
                out = own if out is None else out + own
        if out is not None:
            yield pa.RecordBatch.from_arrays([pa.array([out.tobytes()], pa.binary())], ["sums"])

    return sum(np.frombuffer(r.sums) for r in blocks.mapInArrow(run, "sums binary").collect())


def find_spans(text: str, model: Boosted) -> tuple[list[tuple[int, int, int]], list[tuple[int, int, int]]]:
    """``(base spans, all spans)`` of a text; added spans that overlap a base span or a better added one go."""
    base = base_spans(text)
    proposed = candidates(text)
    if not proposed:
        return base, base
    x = np.array([span_features(text, *c) for c in proposed], float)
    score = model.score(x)
    ok = model.selects(x, score)
    taken, added = [(a, b) for a, _, b in base], []
    for k in sorted(np.flatnonzero(ok), key=lambda k: (-score[k], proposed[k])):
        a, kind, b = proposed[k]
        if all(b <= c or d <= a for c, d in taken):
            added.append((a, kind, b))
            taken.append((a, b))
    return base, sorted(base + added)


def listed(spans: list[tuple[int, int, int]]) -> str:
    return ",".join(f"{KINDS[k]}:{a}:{b}" for a, k, b in sorted(spans))


def personal_data(docs: DataFrame, model: Boosted | None = None) -> DataFrame:
    """Spans of each row of ``docs(doc_id, text)``; null and empty texts have none.

    Repeated rows get equal results; other columns are ignored; an empty table gives no rows.
    """
    shared = docs.sparkSession.sparkContext.broadcast(model or train(docs=docs))

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            counts, digest, spans, total = [[], [], [], []], [], [], []
            for text in batch.column(1).to_pylist():
                base, every = find_spans(text or "", shared.value)
                for k in range(4):
                    counts[k].append(sum(s[1] == k for s in base))
                digest.append(hashlib.sha256(listed(base).encode()).hexdigest())
                spans.append(listed(every))
                total.append(len(every))
            yield pa.RecordBatch.from_arrays([batch.column(0).cast(pa.int64()), *[pa.array(c, pa.int64()) for c in counts], pa.array(digest, pa.string()), pa.array(spans, pa.string()), pa.array(total, pa.int64())], ["doc_id", "n_email", "n_ip", "n_card", "n_phone", "base_sha256", "spans", "n_spans"])

    return docs.select("doc_id", "text").mapInArrow(run, "doc_id long, n_email long, n_ip long, n_card long, n_phone long, base_sha256 string, spans string, n_spans long")


def redact(text: str, spans: list[tuple[int, int, int]]) -> str:
    """``text`` with each span replaced by its kind in brackets; overlapping spans become one."""
    out, at = [], 0
    for a, k, b in spans:
        if b <= at:
            continue
        if a >= at:
            out.append(text[at:a] + f"[{KINDS[k].upper()}]")
        at = b
    return "".join(out) + text[at:]


def redacted(docs: DataFrame, model: Boosted | None = None) -> DataFrame:
    """``docs`` with redacted texts (null stays null) and ``n_chars``, if there, recounted."""
    shared = docs.sparkSession.sparkContext.broadcast(model or train(docs=docs))

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            at = batch.schema.get_field_index("text")
            new = [None if t is None else redact(t, find_spans(t, shared.value)[1]) for t in batch.column(at).to_pylist()]
            cols = [pa.array(new, batch.column(at).type) if k == at else c for k, c in enumerate(batch.columns)]
            if (n := batch.schema.get_field_index("n_chars")) >= 0:
                cols[n] = pa.array([None if t is None else len(t) for t in new], pa.int64()).cast(batch.column(n).type)
            yield pa.RecordBatch.from_arrays(cols, batch.schema.names)

    return docs.mapInArrow(run, docs.schema)


def run_query(spark: SparkSession, docs: DataFrame) -> DataFrame:
    return personal_data(docs)
