"""Personal data: four base patterns that always stay, and further spans chosen by boosted trees.

Base kinds are matched leftmost and without overlap per kind, over whole texts, in time linear in the text: e-mail is found
from its at-signs, addresses from the starts of runs of digits.

The method for further spans: generators of high recall propose overlapping candidates (assigned credentials, long mixed
tokens, telephone-like and identity-like digit groups, bank accounts, spelled-out e-mail). Gradient-boosted trees score each
candidate from its format and context. Scores are calibrated by a logistic fit on examples held out from the boosting, and
each kind's threshold is the lowest that keeps a wanted precision on a third set. Accepted candidates are taken best first
(ties: the earlier one), and one that overlaps a base span or a better candidate is dropped. There are no labelled spans in
the corpus, so the trees are fitted on examples made from a fixed seed: formats of each kind, some without a word that speaks
for them, and look-alikes (prices, dates, versions, hashes of commits and files, part numbers, names with separators), some
beside such a word. So the two overlap, and the thresholds give up the candidates that can't be told apart.

Time is linear in a text's length, for the generators as well.
"""

from __future__ import annotations

import hashlib
import math
import random
import re
from bisect import bisect_left
from collections import Counter
from dataclasses import dataclass
from functools import lru_cache

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from quarry.llm import common

BASE_KINDS = ("email", "ip", "card", "phone")
MORE_KINDS = ("secret", "contact", "identity", "account", "spelled")

_LOCAL = frozenset("ABCDEFGHIJKLMNOPQRSTUVWXYZabcdefghijklmnopqrstuvwxyz0123456789._%+-")
_DOMAIN = re.compile(r"[A-Za-z0-9-]+(?:\.[A-Za-z0-9-]+)+")
_IP = re.compile(r"(?<![0-9])[0-9]+\.[0-9]+\.[0-9]+\.[0-9]+")
_CARD = re.compile(r"[0-9](?:[ -]?[0-9]){15,}")
_PHONE = re.compile(r"\+[0-9][ ().0-9-]+[0-9]")


def luhn(digits: str) -> bool:
    total = 0
    for place, digit in enumerate(reversed(digits)):
        value = int(digit) * (2 if place % 2 else 1)
        total += value - 9 if value > 9 else value
    return total % 10 == 0


def base_spans(text: str) -> dict[str, list[tuple[int, int]]]:
    """Spans of the base kinds in code points, end exclusive. A match that fails its check is dropped and not retried."""
    out: dict[str, list[tuple[int, int]]] = {kind: [] for kind in BASE_KINDS}
    at, end = text.find("@"), 0
    while at >= 0:
        start = at
        while start > end and text[start - 1] in _LOCAL:
            start -= 1
        if start < at and (domain := _DOMAIN.match(text, at + 1)):
            end = domain.end()
            out["email"].append((start, end))
        at = text.find("@", max(at + 1, end))
    for m in _IP.finditer(text):
        if all(len(part.lstrip("0")) <= 3 and int(part.lstrip("0") or 0) <= 255 for part in m[0].split(".")):
            out["ip"].append(m.span())
    for m in _CARD.finditer(text):
        digits = m[0].replace(" ", "").replace("-", "")
        if len(digits) <= 19 and luhn(digits):
            out["card"].append(m.span())
    if "+" in text:
        for m in _PHONE.finditer(text):
            if 8 <= sum(c.isdigit() for c in m[0]) <= 15:
                out["phone"].append(m.span())
    return out


#: Generators by kind; each is meant to miss nothing of its kind and to propose much besides. Spelled-out mail is found from its
#: bracketed "at".
GENERATORS = {
    "secret": (re.compile(r"(?<![A-Za-z0-9+/_=-])[A-Za-z0-9+/_=-]{16,}"),),
    "contact": (re.compile(r"(?<![0-9+(])\(?[0-9]{2,4}\)?[ ./-][0-9][0-9 ./-]{4,12}[0-9](?![0-9])"),),
    "identity": (re.compile(r"(?<![0-9-])[0-9]{3}[- ][0-9]{2}[- ][0-9]{4}(?![0-9-])"),),
    "account": (re.compile(r"(?<![A-Za-z0-9])[A-Z]{2}[0-9]{2}(?: ?[A-Z0-9]{4}){2,7}(?: ?[A-Z0-9]{1,3})?(?![A-Za-z0-9])"),),
}

#: Words before a span that speak for a kind (fixed values of this module).
CUES = {
    "secret": ("token", "key", "secret", "password", "passwd", "pwd", "apikey", "credential", "auth", "bearer"),
    "contact": ("phone", "tel", "telephone", "call", "mobile", "fax", "cell", "contact"),
    "identity": ("ssn", "social", "security", "id", "passport", "identity"),
    "account": ("iban", "account", "bank", "konto", "compte", "cuenta"),
    "spelled": ("mail", "email", "contact", "write", "reach"),
}
_AT = re.compile(r" ?[\[(] ?at ?[\])] ?([A-Za-z0-9-]+(?: ?[\[(] ?dot ?[\])] ?[A-Za-z0-9-]+|\.[A-Za-z0-9-]+)+)")
_NAME = frozenset("ABCDEFGHIJKLMNOPQRSTUVWXYZabcdefghijklmnopqrstuvwxyz0123456789._-")
_WORD = re.compile(r"[A-Za-z]+")
_DIGIT = re.compile(r"[0-9]")


def candidates(text: str) -> list[tuple[str, int, int]]:
    """Overlapping proposals (kind, start, end)."""
    kinds = ("secret", "contact", "identity", "account") if _DIGIT.search(text) else ("secret",)
    out = [(kind, *m.span()) for kind in kinds for rule in GENERATORS[kind] for m in rule.finditer(text)]
    if "at" in text and ("(" in text or "[" in text):
        end = 0
        for m in _AT.finditer(text):
            start = m.start()
            while start > end and text[start - 1] in _NAME:  # what lies between two of them is passed over once
                start -= 1
            if start < m.start():
                out.append(("spelled", start, m.end()))
            end = m.end()
    return out


def features(text: str, kind: str, start: int, end: int) -> list[float]:
    """Format of the span and its near context."""
    span = text[start:end]
    n = len(span)
    digits = sum(c.isdigit() for c in span)
    lower = sum(c.islower() for c in span)
    upper = sum(c.isupper() for c in span)
    entropy = -sum(c / n * math.log2(c / n) for c in Counter(span[:256]).values()) if n <= 256 else -sum(c / 256 * math.log2(c / 256) for c in Counter(span[:256]).values())
    before = text[max(0, start - 32) : start]
    words = [w.lower() for w in _WORD.findall(before)[-3:]]
    cue = next((len(words) - i for i, w in enumerate(words) if w in CUES[kind]), 0)
    turns = sum(a.isdigit() != b.isdigit() for a, b in zip(span, span[1:], strict=False))
    hexadecimal = float(all(c in "0123456789abcdefABCDEF" for c in span))
    groups = len(re.findall(r"[0-9]+", span))
    checked = 0.0
    if kind == "account":
        flat = span.replace(" ", "")
        moved = flat[4:] + flat[:4]
        checked = float(int("".join(str(int(c, 36)) for c in moved)) % 97 == 1)
    year = float(bool(re.match(r"\(?(?:19|20)[0-9]{2}\)?[ ./-][01]?[0-9][ ./-][0-3]?[0-9]\b", span)))
    assigned = float(bool(re.search(r"[=:]\s*[\"']?$", before)))
    quoted = float(before[-1:] in "\"'" and text[end : end + 1] in "\"'" and before[-1:] != "")
    money = float(bool(re.search(r"[$€£]\s*$", before)) or text[end : end + 2].strip()[:1] in ("%", "€", "$"))
    return [float(MORE_KINDS.index(kind)), float(n), digits / n, lower / n, upper / n, entropy, float(cue), turns / n, hexadecimal, float(groups), checked, year, assigned, quoted, money, float("-" in span), float("/" in span)]


class BoostedTrees:
    """Logistic gradient boosting on binned features; trees of a fixed depth as flat arrays."""

    def __init__(self, rounds: int = 60, depth: int = 3, rate: float = 0.2, bins: int = 32, ridge: float = 1.0):
        self.rounds, self.depth, self.rate, self.bins, self.ridge = rounds, depth, rate, bins, ridge

    def fit(self, x: np.ndarray, y: np.ndarray) -> BoostedTrees:
        self.cuts = [np.unique(np.quantile(column, np.linspace(0, 1, self.bins + 1)[1:-1])) for column in x.T]
        binned = self._bin(x)
        self.start = math.log((y.sum() + 1) / (len(y) - y.sum() + 1))
        raw, self.trees = np.full(len(y), self.start), []
        for _ in range(self.rounds):
            p = 1 / (1 + np.exp(-raw))
            tree, leaf = self._tree(binned, y - p, p * (1 - p))
            self.trees.append(tree)
            raw += tree[2][leaf]
        return self

    def _bin(self, x: np.ndarray) -> np.ndarray:
        return np.stack([np.searchsorted(cut, column, side="left") for cut, column in zip(self.cuts, x.T, strict=True)], axis=1)

    def _tree(self, binned: np.ndarray, slope: np.ndarray, bend: np.ndarray):
        inner = 2**self.depth - 1
        feature, cut, at = np.zeros(inner, int), np.full(inner, self.bins + 1), np.zeros(len(slope), int)
        for node in range(inner):
            rows = np.flatnonzero(at == node)
            best = 1e-6
            if len(rows) >= 8:
                g, h = slope[rows], bend[rows]
                whole = g.sum() ** 2 / (h.sum() + self.ridge)
                for f in range(binned.shape[1]):
                    left_g = np.cumsum(np.bincount(binned[rows, f], g, self.bins + 1))[:-1]
                    left_h = np.cumsum(np.bincount(binned[rows, f], h, self.bins + 1))[:-1]
                    gain = left_g**2 / (left_h + self.ridge) + (g.sum() - left_g) ** 2 / (h.sum() - left_h + self.ridge) - whole
                    b = int(gain.argmax())
                    if gain[b] > best:
                        best, feature[node], cut[node] = gain[b], f, b
            at[rows] = 2 * node + 1 + (binned[rows, feature[node]] > cut[node])
        leaf = at - inner
        g = np.bincount(leaf, slope, inner + 1)
        h = np.bincount(leaf, bend, inner + 1)
        return (feature, cut, self.rate * g / (h + self.ridge)), leaf

    def raw(self, x: np.ndarray) -> np.ndarray:
        binned, inner = self._bin(x), 2**self.depth - 1
        out = np.full(len(x), self.start)
        rows = np.arange(len(x))
        for feature, cut, leaf in self.trees:
            at = np.zeros(len(x), int)
            for _ in range(self.depth):
                at = 2 * at + 1 + (binned[rows, feature[at]] > cut[at])
            out += leaf[at - inner]
        return out


@dataclass
class SpanModel:
    trees: BoostedTrees
    slope: float
    shift: float
    thresholds: dict[str, float]

    def scores(self, x: np.ndarray) -> np.ndarray:
        return 1 / (1 + np.exp(-(self.slope * self.trees.raw(x) + self.shift)))


def made_examples(seed: int, n: int) -> list[tuple[str, str, int, int, int]]:
    """(text, kind, start, end, label): formats of each kind and look-alikes among invented words."""
    r = random.Random(seed)
    digit = lambda k: "".join(r.choices("0123456789", k=k))
    letters = lambda k: "".join(r.choices("abcdefghijklmnopqrstuvwxyz", k=k))
    mixed = lambda k: "".join(r.choices("ABCDEFGHIJKLMNOPQRSTUVWXYZabcdefghijklmnopqrstuvwxyz0123456789", k=k))
    hexes = lambda k: "".join(r.choices("0123456789abcdef", k=k))
    words = lambda k: " ".join(letters(r.randint(1, 9)) for _ in range(k))

    def iban() -> str:
        body = digit(18)
        country = r.choice(("DE", "FR", "ES", "GB"))
        rest = int("".join(str(int(c, 36)) for c in body + country + "00")) % 97
        flat = f"{country}{98 - rest:02d}{body}"
        return flat if r.random() < 0.5 else " ".join(flat[i : i + 4] for i in range(0, len(flat), 4))

    cued = lambda kind: r.choice(CUES[kind])
    maybe = lambda kind, p: f"{cued(kind)} " if r.random() < p else ""
    good = (
        lambda: ("secret", f'{cued("secret")} = "', r.choice((hexes, mixed))(r.choice((16, 20, 24, 32, 40, 64))), '"'),
        lambda: ("secret", f"{cued('secret')}{r.choice((': ', '=', ' '))}", mixed(r.randint(20, 48)), ""),
        lambda: ("secret", maybe("secret", 0.5), r.choice((hexes, mixed))(r.choice((24, 32, 40))), ""),
        lambda: ("contact", f"{cued('contact')} ", f"({digit(3)}) {digit(3)}-{digit(4)}", ""),
        lambda: ("contact", maybe("contact", 0.6), f"{digit(3)}{r.choice('-. ')}{digit(3)}{r.choice('-. ')}{digit(4)}", ""),
        lambda: ("identity", maybe("identity", 0.7), f"{digit(3)}{r.choice('--- ')}{digit(2)}-{digit(4)}", ""),
        lambda: ("account", r.choice((f"{cued('account')} ", "")), iban(), ""),
        lambda: ("spelled", r.choice(("", f"{cued('spelled')} ")), f"{letters(6)} {r.choice(('[at]', '(at)'))} {letters(6)} {r.choice(('[dot]', '(dot)'))} com", ""),
        lambda: ("spelled", maybe("spelled", 0.5), f"{letters(r.randint(3, 9))} {r.choice(('[at]', '(at)'))} {letters(5)}.{r.choice(('com', 'org', 'net'))}", ""),
    )
    bad = (
        lambda: ("secret", maybe("secret", 0.1), letters(r.randint(16, 60)), ""),
        lambda: ("secret", maybe("secret", 0.2), "-".join(letters(r.randint(3, 9)) for _ in range(r.randint(3, 5))) + digit(r.randint(0, 2)), ""),
        lambda: ("secret", r.choice(("", "sha ", "commit ", "md5: ", maybe("secret", 0.2))), r.choice((hexes, mixed))(r.choice((20, 32, 40, 64))), ""),
        lambda: ("secret", "", digit(r.randint(16, 24)), ""),
        lambda: ("secret", "", letters(2) + "=" * r.randint(16, 40), ""),
        lambda: ("secret", "", "/".join(letters(r.randint(2, 8)) for _ in range(r.randint(4, 7))), ""),
        lambda: ("contact", "", f"{r.randint(1900, 2030)}-{r.randint(1, 12):02d}-{r.randint(1, 28):02d} {r.randint(10, 23)}", ""),
        lambda: ("contact", r.choice(("", "$", maybe("contact", 0.2))), f"{digit(3)} {digit(3)} {digit(3)}", r.choice((" EUR", "%", ""))),
        lambda: ("contact", maybe("contact", 0.1), f"{digit(r.choice((3, 4)))}{r.choice(' .-')}{digit(4)}{r.choice(' .-')}{digit(4)}", ""),
        lambda: ("contact", r.choice(("part ", "order ", "")), f"{digit(3)}-{digit(3)}-{digit(4)}", ""),
        lambda: ("identity", "", f"{digit(3)} {digit(2)} {digit(4)}", ""),
        lambda: ("identity", r.choice(("part ", "no ", "order ", maybe("identity", 0.2))), f"{digit(3)}-{digit(2)}-{digit(4)}", ""),
        lambda: ("account", maybe("account", 0.2), f"{r.choice(('AB', 'XY', 'DE', 'ISO'[:2]))}{digit(2)} {mixed(4).upper()} {mixed(4).upper()} {digit(4)}", ""),
        lambda: ("spelled", maybe("spelled", 0.1), f"{letters(4)} (at) {letters(4)}.{letters(r.randint(3, 7))}", ""),
    )
    out = []
    while len(out) < n:
        label = r.random() < 0.5
        kind, before, span, after = r.choice(good if label else bad)()
        lead = words(r.randint(0, 6))
        text = f"{lead}{' ' if lead else ''}{before}{span}{after} {words(r.randint(0, 6))}"
        start = len(lead) + bool(lead) + len(before)
        for proposed, a, b in candidates(text):
            out.append((text, proposed, a, b, int(label and proposed == kind and a <= start + 1 and b >= start + len(span) - 1)))
    return out


@lru_cache(maxsize=2)
def span_model(seed: int = 7, n: int = 10_000, precision: float = 0.95) -> SpanModel:
    """Boost on three fifths of the made examples, calibrate on the fourth and set thresholds on the last."""
    rows = made_examples(seed, n)
    x = np.array([features(text, kind, a, b) for text, kind, a, b, _ in rows])
    y = np.array([row[-1] for row in rows], float)
    part = np.arange(len(rows)) % 5
    held, last = part == 3, part == 4
    trees = BoostedTrees().fit(x[part < 3], y[part < 3])
    raw = trees.raw(x[held])
    slope, shift = 1.0, 0.0
    for _ in range(50):  # Newton steps of the two-parameter logistic fit
        p = 1 / (1 + np.exp(-(slope * raw + shift)))
        w = np.maximum(p * (1 - p), 1e-6)
        gradient = np.array([((y[held] - p) * raw).sum() - 0.01 * slope, (y[held] - p).sum()])
        curve = np.array([[(w * raw * raw).sum() + 0.01, (w * raw).sum()], [(w * raw).sum(), w.sum() + 1e-6]])
        slope, shift = np.array([slope, shift]) + np.linalg.solve(curve, gradient)
    model = SpanModel(trees, float(slope), float(shift), {})
    p, kinds = model.scores(x[last]), x[last][:, 0].astype(int)
    for number, kind in enumerate(MORE_KINDS):
        mine = kinds == number
        order = np.argsort(-p[mine], kind="stable")
        right = np.cumsum(y[last][mine][order]) / np.arange(1, mine.sum() + 1)
        keep = np.flatnonzero(right >= precision)
        model.thresholds[kind] = float(p[mine][order][keep[-1]]) if len(keep) else 1.1
    return model


def apart(spans: list[tuple[int, int]]) -> list[tuple[int, int]]:
    """Sorted spans without overlap that cover the same places."""
    out: list[tuple[int, int]] = []
    for a, b in sorted(spans):
        if out and a < out[-1][1]:
            out[-1] = (out[-1][0], max(b, out[-1][1]))
        else:
            out.append((a, b))
    return out


def find_spans(texts: list[str], model: SpanModel) -> list[tuple[dict[str, list[tuple[int, int]]], list[tuple[str, int, int]]]]:
    """For each text its base spans and all its spans (base kinds, then further kinds; by start within a kind)."""
    based = [base_spans(text) for text in texts]
    proposed = [(i, c) for i, text in enumerate(texts) for c in candidates(text)]
    chosen: list[list[tuple[str, int, int]]] = [[] for _ in texts]
    if proposed:
        p = model.scores(np.array([features(texts[i], *c) for i, c in proposed]))
        best_first = sorted(((-p[k], i, c) for k, (i, c) in enumerate(proposed) if p[k] >= model.thresholds[c[0]]), key=lambda t: (t[0], t[1], t[2][1], t[2][2], t[2][0]))
        taken: dict[int, list[tuple[int, int]]] = {}
        for _, i, (kind, a, b) in best_first:
            if i not in taken:
                taken[i] = apart([s for k in BASE_KINDS for s in based[i][k]])
            spans = taken[i]
            at = bisect_left(spans, (a, b))
            if (at == len(spans) or b <= spans[at][0]) and (at == 0 or spans[at - 1][1] <= a):
                spans.insert(at, (a, b))
                chosen[i].append((kind, a, b))
    out = []
    for base, more in zip(based, chosen, strict=True):
        every = [(kind, *span) for kind in BASE_KINDS for span in base[kind]]
        every += sorted(more, key=lambda s: (MORE_KINDS.index(s[0]), s[1]))
        out.append((base, every))
    return out


def redact(text: str, spans: list[tuple[str, int, int]]) -> str:
    """Replace each span by its kind in brackets; of overlapping spans the earlier, then longer one names the place."""
    out, at = [], 0
    for kind, a, b in sorted(spans, key=lambda s: (s[1], -s[2])):
        if a >= at:
            out += [text[at:a], f"[{kind.upper()}]"]
        at = max(at, b)
    return "".join([*out, text[at:]])


def spelled(spans) -> str:
    return ",".join(f"{kind}:{a}:{b}" for kind, a, b in spans)


def scan(docs: DataFrame, redacted: bool = False) -> DataFrame:
    """(doc_id, counts of base kinds, base_sha256, spans, n_more, n_spans[, text redacted]) for every row; null and empty texts
    have no spans; repeated rows stay. An empty table gives none."""
    common.small_batches(docs.sparkSession)
    model = span_model()

    def make():
        def step(batch: pa.RecordBatch) -> dict:
            texts = batch.column(1).to_pylist()
            found = find_spans(texts, model)
            out = {"doc_id": batch.column(0)} | {f"n_{k}": [len(base[k]) for base, _ in found] for k in BASE_KINDS}
            out["base_sha256"] = [hashlib.sha256(spelled((k, *s) for k in BASE_KINDS for s in base[k]).encode()).hexdigest() for base, _ in found]
            out["spans"] = [spelled(every) for _, every in found]
            out["n_more"] = [len(every) - sum(map(len, base.values())) for base, every in found]
            out["n_spans"] = [len(every) for _, every in found]
            if redacted:
                out["text"] = [redact(text, every) for text, (_, every) in zip(texts, found, strict=True)]
            return out

        return step

    schema = "doc_id bigint," + "".join(f"n_{k} bigint," for k in BASE_KINDS) + "base_sha256 string,spans string,n_more bigint,n_spans bigint" + (",text string" if redacted else "")
    return common.map_batches(docs.select(F.col("doc_id").cast("bigint"), common.text_column()), schema, make)


def op5_pii_spans(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Personal data in every whole text of documents."""
    return scan(common.table(spark, sf_dir, "documents"))
