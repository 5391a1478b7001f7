"""Personal data: fixed patterns, plus spans that boosted trees choose among high-recall candidates.

Four kinds: email, ip, card, phone. The base spans follow fixed patterns and checks and always stay. Generators then
propose overlapping candidates of looser form (addresses spelled out, IPv6, telephone numbers without a plus sign, digit
groups), boosted trees score them by format and context, and of overlapping candidates the likeliest is taken if its
calibrated probability reaches the kind's threshold. The trees are fitted on examples made from rules, with context
words in four languages; thresholds are the least that keep PRECISION on examples that the trees did not see.

Defined results: a null or empty text has no spans; texts of any length are searched whole, in time that grows with
their length; places count code points; of two candidates with equal probability the earlier and longer goes first;
rows that repeat are searched each; an empty table gives an empty result; redacted() keeps other columns as they are.
"""

from __future__ import annotations

import bisect
import hashlib
import re
from collections.abc import Iterator
from functools import lru_cache

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from segseek.llm.boosting import Boosted, logistic
from segseek.llm.common import small_batches, text_of

KINDS = ("email", "ip", "card", "phone")
PRECISION = 0.98
#: Code points before and after a candidate that its context features look at.
BEFORE, AFTER = 40, 12

# fixed patterns
LOCAL = re.compile(r"[A-Za-z0-9._%+-]")
DOMAIN = re.compile(r"@[A-Za-z0-9-]+(?:\.[A-Za-z0-9-]+)+")
IP = re.compile(r"(?<![0-9])[0-9]++\.[0-9]++\.[0-9]++\.[0-9]++")
CARD = re.compile(r"[0-9](?:[\x20-]?[0-9])++")
PHONE = re.compile(r"\+[0-9][\x20().0-9-]+[0-9]")
ANY = re.compile(r"[0-9@]|[(\[{] ?at ?[)\]}]|[0-9a-f]::?[0-9a-f]|[0-9a-f]::|::[0-9a-f]", re.I)

LOCALS = frozenset("ABCDEFGHIJKLMNOPQRSTUVWXYZabcdefghijklmnopqrstuvwxyz0123456789._%+-")


def digits_of(text: str) -> str:
    return "".join(c for c in text if "0" <= c <= "9")


def luhn(digits: str) -> bool:
    total = 0
    for k, c in enumerate(reversed(digits)):
        d = ord(c) - 48
        if k % 2:
            d = 2 * d - 9 * (d > 4)
        total += d
    return total % 10 == 0


def emails(text: str) -> list[tuple[int, int]]:
    """Leftmost non-overlapping addresses, found from their @ signs."""
    out, done, at = [], 0, text.find("@")
    while at >= 0:
        m = DOMAIN.match(text, at)
        if m:
            start = at
            while start > done and text[start - 1] in LOCALS:
                start -= 1
            if start < at:
                out.append((start, m.end()))
                done = m.end()
        at = text.find("@", max(at + 1, done))
    return out


def base_spans(text: str) -> list[tuple[str, int, int]]:
    """(kind, start, end) by kind, then start."""
    if not ANY.search(text):
        return []
    out = [("email", a, b) for a, b in emails(text)] if "@" in text else []
    out += [("ip", m.start(), m.end()) for m in IP.finditer(text) if all(len(p.lstrip("0")) <= 3 and int(p) <= 255 for p in m[0].split("."))]
    for m in CARD.finditer(text):
        d = digits_of(m[0])
        if 13 <= len(d) <= 19 and luhn(d):
            out.append(("card", m.start(), m.end()))
    if "+" in text:
        out += [("phone", m.start(), m.end()) for m in PHONE.finditer(text) if 9 <= len(digits_of(m[0])) <= 15]
    return out


#: High-recall generators. Every repeat is bounded or possessive, so none takes more than linear time.
GENERATORS = [
    ("email", re.compile(r"(?<![\w.+-])[\w.+-]{1,64}+ ?(?:\(at\)|\[at\]|\{at\}|\( at \)|\[ at \]|@) ?[\w-]{1,63}(?:(?: ?(?:\(dot\)|\[dot\]|\{dot\}|\( dot \)|\[ dot \]) ?|\.)[\w-]{2,63}){1,4}", re.I)),
    ("ip", re.compile(r"(?<![\w:])(?:[0-9a-f]{1,4}:){2,7}(?::?[0-9a-f]{1,4}){1,7}(?![\w:])", re.I)),
    ("ip", re.compile(r"(?<![\w:])(?=:{0,2}[0-9a-f])(?:[0-9a-f]{1,4}(?::[0-9a-f]{1,4}){0,6})?::(?:[0-9a-f]{1,4}(?::[0-9a-f]{1,4}){0,6})?(?![\w:])", re.I)),
    ("ip", re.compile(r"(?<![\w.])[0-9]{1,3}(?: ?\. ?[0-9]{1,3}){3}(?![\w.])")),
    ("phone", re.compile(r"(?<![\w+])\(?[0-9]{2,11}\)?(?:[ ./-]{1,2}\(?[0-9]{2,11}\)?){1,5}(?![\w])")),
    ("phone", re.compile(r"(?<![\w.+])[0-9]{9,15}(?!\w)")),
    ("phone", re.compile(r"(?<![\w+])00[1-9][0-9 ./-]{7,18}[0-9](?!\w)")),
    ("card", re.compile(r"(?<![\w.])[0-9]{4}(?:[ .-]{1,2}[0-9]{4}){2}[ .-]{1,2}[0-9]{1,7}(?!\w)")),
    ("card", re.compile(r"(?<![\w.])[0-9]{13,19}(?!\w)")),
]

#: Words that hint at a kind when they stand before a span.
HINTS = {
    "email": "mail e-mail email contact write reply correo courriel mailto kontakt schreiben".split(),
    "ip": "ip host server address addr ping gateway login adresse direccion serveur".split(),
    "card": "card visa mastercard amex credit karte kreditkarte carte tarjeta credito pan payment".split(),
    "phone": "tel phone call fax mobile cell telephone telefon handy anruf rufen appelez telefono llame whatsapp sms".split(),
    "other": "order invoice version isbn issn price total no nr number page date id ref token sku model year rechnung bestellung facture pedido lot".split(),
}
SEPARATORS = "-./ ():"


def features(text: str, kind: str, start: int, end: int) -> list[float]:
    span, d = text[start:end], digits_of(text[start:end])
    before, after = text[max(0, start - BEFORE) : start].lower(), text[end : end + AFTER]
    words = set(re.findall(r"[^\W\d_]+(?:-[^\W\d_]+)?", before))
    groups = [len(g) for g in re.findall(r"[0-9]+", span)]
    x = [float(kind == k) for k in KINDS]
    x += [len(span), len(d), len(groups), max(groups, default=0), min(groups, default=0), len(set(d)), float(luhn(d)) if d else 0.0]
    x += [span.count(c) for c in SEPARATORS]
    x += [float(bool(words & set(HINTS[k]))) for k in HINTS]
    x += [sum(c.isalpha() for c in span), float("at" in span.lower()), float("dot" in span.lower()), float(span[:1] == "("), float(span[:1] == "0"), float(span[:2] == "00")]
    x += [float(before[-1:].isalnum()), float(before.endswith(":") or before.endswith(": ")), float(before[-2:-1] in "$€£#="), float(after[:1].isalnum()), float(after[:1] in ".,;!?\n" and after != "")]
    x += [float(bool(re.fullmatch(r"(19|20)\d\d[-./ ]\d\d?[-./ ]\d\d?|\d\d?[-./]\d\d?[-./](19|20)?\d\d", span))), float(span.count("::")), float(bool(re.search(r"[a-f]", span.lower())))]
    return x


def candidates(text: str) -> list[tuple[str, int, int]]:
    return sorted({(kind, m.start(), m.end()) for kind, g in GENERATORS for m in g.finditer(text)}, key=lambda s: (s[1], -s[2], s[0]))


def forms(rng: np.random.Generator) -> tuple[dict[str, list], list]:
    """Makers of true spans by kind, and of look-alikes."""
    pick = lambda xs: xs[int(rng.integers(len(xs)))]
    num = lambda k: "".join(map(str, rng.integers(0, 10, k)))
    name = lambda: "".join(pick("abcdefghilmnoprstuv") for _ in range(int(rng.integers(3, 9))))

    def paid(k: int = 16) -> str:
        body = pick("3456") + num(k - 2)
        return next(body + str(c) for c in range(10) if luhn(body + str(c)))

    def grouped(d: str, size: int, sep: str) -> str:
        return sep.join(d[i : i + size] for i in range(0, len(d), size))

    true = {
        "email": [lambda: f"{name()}{pick(['(at)', ' (at) ', '[at]', ' [at] ', '{at}'])}{name()}{pick(['.', ' [dot] ', '(dot)', ' (dot) '])}{pick(['com', 'org', 'net', 'de', 'fr', 'es'])}", lambda: f"{name()} @ {name()}.com"],
        "ip": [lambda: ":".join(f"{int(v):x}" for v in rng.integers(1, 65536, 8)), lambda: f"fe80::{int(rng.integers(1, 65536)):x}:{int(rng.integers(1, 65536)):x}", lambda: f"2001:db8::{int(rng.integers(1, 65536)):x}:{int(rng.integers(1, 65536)):x}", lambda: f"fe80::{int(rng.integers(1, 65536)):x}", lambda: f"::{int(rng.integers(1, 65536)):x}", lambda: " . ".join(str(v) for v in rng.integers(1, 256, 4))],
        "card": [lambda: grouped(paid(), 4, pick([".", "--", " - "[1:], "  "])), lambda: grouped(paid(), 4, ".")],
        "phone": [lambda: f"({num(3)}) {num(3)}-{num(4)}", lambda: f"{num(3)}-{num(3)}-{num(4)}", lambda: f"0{num(3)} {num(7)}"[:13], lambda: f"00{pick('1234')}{num(1)} {num(3)} {num(3)} {num(3)}", lambda: f"0{num(1)} {num(2)} {num(2)} {num(2)} {num(2)}", lambda: f"{num(3)}.{num(3)}.{num(4)}", lambda: f"(0{num(3)}) {num(7)}", lambda: f"0{num(int(rng.integers(1, 4)))}{pick('-/ ')}{num(int(rng.integers(6, 9)))}", lambda: pick(["0", ""]) + num(int(rng.integers(9, 12)))],
    }
    false = [lambda: num(int(rng.integers(13, 20))), lambda: f"20{num(2)}-0{pick('123456789')}-1{pick('0123456789')}", lambda: f"{pick('12')}{num(1)}.0{pick('123456789')}.19{num(2)}", lambda: f"{num(3)}-{num(5)}", lambda: f"978-{num(1)}-{num(4)}-{num(4)}-{num(1)}", lambda: f"{num(2)}.{num(3)}.{num(3)}", lambda: f"{num(4)} {num(4)}", lambda: f"{num(2)}:{num(2)}:{num(2)}", lambda: grouped(num(16), 4, "-"), lambda: f"{num(3)} {num(4)} {num(5)}", lambda: f"{num(1)}.{num(1)}.{num(2)}.{num(1)}", lambda: ":".join(f"{int(v):02x}" for v in rng.integers(0, 256, 6)), lambda: f"{name()} at {name()}.", lambda: f"{name()} @ {num(2)}.{num(2)}", lambda: f"{num(1)} @ {num(2)}.{num(3)}", lambda: f"{num(2)}-{num(2)}-{num(2)}", lambda: f"{num(4)}/{num(2)}", lambda: f"{num(3)} - {num(3)}", lambda: num(int(rng.integers(9, 13))), lambda: f"{num(4)}-{num(6)}", lambda: f"{pick('abcdef')}::{name()}"]
    return true, false


def examples(n: int = 5000, seed: int = 3) -> tuple[np.ndarray, np.ndarray, list[str]]:
    """Features, labels and kinds of candidates in made-up sentences; a candidate that covers the true span is 1."""
    rng = np.random.default_rng(seed)
    pick = lambda xs: xs[int(rng.integers(len(xs)))]
    name = lambda: "".join(pick("abcdefghilmnoprstuv") for _ in range(int(rng.integers(3, 9))))
    true, false = forms(rng)
    x, y, kinds = [], [], []
    for _ in range(n):
        kind = pick([*KINDS, "other", "other", "other"])
        span = pick(false)() if kind == "other" else pick(true[kind])()
        hint = pick(HINTS[kind]) if kind == "other" or rng.random() < 0.8 else pick(HINTS["other"]) if rng.random() < 0.1 else name()
        hint = name() if kind == "other" and rng.random() < 0.6 else hint
        before = f"{' '.join(name() for _ in range(3))} {pick([hint, hint.title()])}{pick([': ', ' ', ' = ', ' is '])}"
        text = before + span + pick([" ", ". ", ", ", "\n"]) + " ".join(name() for _ in range(3))
        start, end = len(before), len(before) + len(span)
        for k, a, b in candidates(text):
            x.append(features(text, k, a, b))
            y.append(float(k == kind and a <= start and b >= end))
            kinds.append(k)
    return np.array(x), np.array(y), kinds


class Selector:
    """The trees, the calibration of their log-odds, and a threshold for each kind."""

    def __init__(self, seed: int = 3) -> None:
        x, y, _ = examples(seed=seed)
        self.trees = Boosted(trees=80, depth=4, rate=0.2).fit(x, y)
        x, y, kinds = examples(2500, seed + 1)
        score = self.trees.log_odds(x)
        self.line = logistic(score[:, None], y, ridge=1e-3)
        p = self.probability(score)
        self.threshold = {}
        for kind in KINDS:
            own = np.array([k == kind for k in kinds])
            order = np.argsort(-p[own], kind="stable")
            right = np.cumsum(y[own][order]) / np.arange(1, len(order) + 1)
            good, ranked = np.flatnonzero(right >= PRECISION), np.append(p[own][order], 0.0)
            # half way to the next lower probability: where all are right, that of the last says nothing
            self.threshold[kind] = max(0.5, float(ranked[good[-1]] + ranked[good[-1] + 1]) / 2) if len(good) else 2.0

    def probability(self, score: np.ndarray) -> np.ndarray:
        return 1 / (1 + np.exp(-np.clip(score * self.line[0] + self.line[1], -30, 30)))

    def chosen(self, text: str, base: list[tuple[str, int, int]]) -> list[tuple[str, int, int]]:
        """Spans beyond the base ones; none overlaps a base span or another."""
        taken = sorted((a, b) for _, a, b in base)
        starts = [a for a, _ in taken]
        ends = np.maximum.accumulate([b for _, b in taken]).tolist() if taken else []

        def free(a: int, b: int) -> bool:
            k = int(np.searchsorted(starts, b))
            return not k or ends[k - 1] <= a

        open_ = [c for c in candidates(text) if free(c[1], c[2])]
        if not open_:
            return []
        p = self.probability(self.trees.log_odds(np.array([features(text, *c) for c in open_])))
        out: list[tuple[str, int, int]] = []
        used: list[tuple[int, int]] = []  # those taken, in order of place; none overlaps another
        for k in sorted(range(len(open_)), key=lambda k: (-p[k], open_[k][1], -open_[k][2])):
            kind, a, b = open_[k]
            if p[k] < self.threshold[kind]:
                continue
            at = bisect.bisect_left(used, (a, b))
            if (at == 0 or used[at - 1][1] <= a) and (at == len(used) or used[at][0] >= b):
                out.append(open_[k])
                used.insert(at, (a, b))
        return out


@lru_cache(1)
def selector() -> Selector:
    """Fitted once on the driver, from fixed seeds, and sent to the workers."""
    return Selector()


def listed(spans: list[tuple[str, int, int]]) -> str:
    return ",".join(f"{k}:{a}:{b}" for k, a, b in sorted(spans, key=lambda s: (KINDS.index(s[0]), s[1])))


def found(docs: DataFrame) -> DataFrame:
    """(doc_id, n_email, n_ip, n_card, n_phone, base_sha256, spans, n_added) of every row of docs."""
    chooser = selector()

    def search(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        none = hashlib.sha256(b"").hexdigest()
        for pdf in batches:
            out = []
            for text in pdf["text"]:
                if not ANY.search(text):
                    out.append((0, 0, 0, 0, none, "", 0))
                    continue
                base = base_spans(text)
                more = chooser.chosen(text, base)
                n = [sum(s[0] == k for s in base) for k in KINDS]
                out.append((*n, hashlib.sha256(listed(base).encode()).hexdigest(), listed(base + more), len(more)))
            made = pd.DataFrame(out, columns=["n_email", "n_ip", "n_card", "n_phone", "base_sha256", "spans", "n_added"], index=pdf.index)
            yield pd.concat([pdf[["doc_id"]], made], axis=1)

    schema = "doc_id long, n_email long, n_ip long, n_card long, n_phone long, base_sha256 string, spans string, n_added long"
    return small_batches(docs).select(F.col("doc_id").cast("long"), text_of().alias("text")).mapInPandas(search, schema)


def hidden(text: str | None, chooser: Selector) -> str | None:
    """text with a mark in place of each span; spans that overlap get the first one's mark."""
    if not text or not ANY.search(text):
        return text
    base = base_spans(text)
    out, at = [], 0
    for kind, a, b in sorted(base + chooser.chosen(text, base), key=lambda s: (s[1], -s[2])):
        if a >= at:
            out += [text[at:a], f"<{kind.upper()}>"]
        at = max(at, b)
    return "".join([*out, text[at:]])


def redacted(docs: DataFrame) -> DataFrame:
    """docs with the spans in their texts replaced by marks, and n_chars counted anew where there is such a column."""
    chooser = selector()

    @F.pandas_udf("string")
    def hide(texts: pd.Series) -> pd.Series:
        return texts.map(lambda t: hidden(t, chooser))

    out = small_batches(docs).withColumn("text", hide("text"))
    if "n_chars" in docs.columns:
        out = out.withColumn("n_chars", F.char_length("text").cast(docs.schema["n_chars"].dataType))
    return out.select(*[f"`{c}`" for c in docs.columns])
