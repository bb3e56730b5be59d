"""Personal data: candidate spans judged by gradient boosting.

Generators of high recall propose overlapping spans; boosted trees over features of format and context score
each one; thresholds calibrated on held-out examples accept it. No table labels personal data, so the trees learn
from EXAMPLES made-up sentences of a seeded generator. Spans of the four base rules always stay.
"""

from __future__ import annotations

import hashlib
import math
import random
import re
from collections.abc import Iterator
from functools import cache

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import load, pieces, small_batches, text_buffer, texts

BASE = ("email", "ip", "card", "phone")
KINDS = (*BASE, "iban", "national_id", "secret")
#: Training sentences, their seed, boosting rounds, depth, shrinkage, and the precision that thresholds must reach.
EXAMPLES, SEED, ROUNDS, DEPTH, RATE, PRECISION = 6000, 11, 60, 3, 0.25, 0.995
#: Characters of context on either side that features may see.
CONTEXT = 32

# -- base rules ------------------------------------------------------------------------------------------

LOCAL = "ABCDEFGHIJKLMNOPQRSTUVWXYZabcdefghijklmnopqrstuvwxyz0123456789._%+-"
EMAIL = re.compile(r"[A-Za-z0-9._%+-]+@[A-Za-z0-9-]+(?:\.[A-Za-z0-9-]+)+")
IP = re.compile(r"(?<![0-9])[0-9]++(?:\.[0-9]++){3}")
CARD = re.compile(r"[0-9](?:[\x20-]?[0-9])+")
PHONE = re.compile(r"\+[0-9][\x20().0-9-]+[0-9]")


def digits(s: str) -> str:
    return "".join(c for c in s if "0" <= c <= "9")


def luhn(d: str) -> bool:
    total = 0
    for i, c in enumerate(reversed(d)):
        n = ord(c) - 48
        if i % 2:
            n = 2 * n - 9 * (n > 4)
        total += n
    return total % 10 == 0


def small_parts(s: str) -> bool:
    return all(len(p := x.lstrip("0")) <= 3 and int(p or 0) <= 255 for x in s.split("."))


def emails(s: str) -> Iterator[tuple[int, int]]:
    """Leftmost non-overlapping matches, found from each @ outward so that long runs cost no more than their length."""
    free, at = 0, s.find("@")
    while at >= 0:
        start = free + len(s[free:at].rstrip(LOCAL))
        free = at + 1
        if start < at and (m := EMAIL.match(s, start)):
            yield m.span()
            free = m.end()
        at = s.find("@", free)


def base_spans(s: str) -> list[tuple[int, int, str]]:
    """(start, end, kind) of the base rules, by start and then kind as listed."""
    out = [(a, b, "email") for a, b in emails(s)]
    out += [(*m.span(), "ip") for m in IP.finditer(s) if small_parts(m[0])]
    out += [(*m.span(), "card") for m in CARD.finditer(s) if 12 <= len(d := digits(m[0])) <= 19 and luhn(d)]
    if "+" in s:
        out += [(*m.span(), "phone") for m in PHONE.finditer(s) if 9 <= len(digits(m[0])) <= 15]
    return sorted(out, key=order)


def order(span: tuple[int, int, str]) -> tuple:
    return span[0], KINDS.index(span[2]), span[1]


# -- candidates ------------------------------------------------------------------------------------------

GENERATORS = [
    ("email", re.compile(r"(?<![\w.+-])[A-Za-z0-9][\w.+-]*+(?:\s?(?:@|\(at\)|\[at\])\s?|\sat\s)[A-Za-z0-9-]++(?:(?:\.|\s?(?:\(dot\)|\[dot\])\s?|\sdot\s)[A-Za-z0-9-]++)++"), "@ (at) [at] dot"),
    ("phone", re.compile(r"(?<![\w.+-])\(?[0-9]{2,5}\)?(?:[ ./-]?\(?[0-9]{2,5}\)?){2,4}(?![\w-])"), ""),
    ("card", re.compile(r"(?<![\w.-])[0-9](?:[ ./-]?[0-9]){11,18}(?![\w-])"), ""),
    ("national_id", re.compile(r"(?<![\w-])[0-9]{3}[- ][0-9]{2}[- ][0-9]{4}(?![\w-])"), ""),
    ("iban", re.compile(r"(?<![A-Za-z0-9])[A-Z]{2}[0-9]{2}(?: ?[A-Z0-9]{4}){3,7}(?: ?[A-Z0-9]{1,3})?(?![A-Za-z0-9])"), ""),
    ("secret", re.compile(r"(?i)(?<![a-z])(?:password|passwd|pwd|secret|token|api[_-]?key)[\"']?\s?[=:]\s?[\"']?[^\s\"']{6,}"), ""),
    ("secret", re.compile(r"(?<![A-Za-z0-9])[A-Z]{4}[A-Z0-9]{16}(?![A-Za-z0-9])"), ""),
]
DOMAIN = re.compile(r"\bdot\b[\s)\]]*(?:com|org|net|edu|gov|info|io|de|fr|es|uk|eu)\b", re.I)
CUES = [re.compile(p, re.I) for p in (r"phone|tel\b|call|mobile|fax|whatsapp", r"card|visa|credit|mastercard|amex", r"\bssn\b|social security|national id|tax id", r"iban|bank|account|transfer", r"pass|secret|token|key|login", r"mail|contact|write|reach", r"order|invoice|version|isbn|part|serial|ref|article|page|date")]


def candidates(s: str) -> list[tuple[int, int, str]]:
    return [(*m.span(), kind) for kind, pattern, _ in GENERATORS for m in pattern.finditer(s)]


def mod97(s: str) -> bool:
    t = s.replace(" ", "")
    return int("".join(str(int(c, 36)) for c in t[4:] + t[:4])) % 97 == 1


def features(s: str, span: tuple[int, int, str]) -> list[float]:
    a, b, kind = span
    x, left, right = s[a:b], s[max(0, a - CONTEXT) : a], s[b : b + CONTEXT]
    d = digits(x)
    groups = [len(g) for g in re.findall(r"[0-9]+", x)] or [0]
    freq = np.unique(list(x), return_counts=True)[1] / len(x)
    return [
        KINDS.index(kind), len(x), len(d), sum(c.isalpha() for c in x), sum(c.isupper() for c in x), x.count(" "), x.count("-"), x.count("."), x.count("/"),
        float("(" in x), float("@" in x), float(bool(re.search(r"\bdot\b|\[dot\]|\(dot\)", x))), float(bool(re.search(r"\(at\)|\[at\]", x))), float(bool(DOMAIN.search(x))), len(groups), max(groups), min(groups), groups[0],
        float(bool(d) and luhn(d)), float(kind == "iban" and mod97(x)), float(-(freq * np.log2(freq)).sum()), len(set(d)),
        *(float(bool(c.search(left))) for c in CUES), float(bool(CUES[4].search(x))), float(left[-1:].isalnum()), float(right[:1].isalnum()), float(x.startswith("AKIA")), float(bool(re.match(r"(19|20)[0-9]{2}[-/.][01]?[0-9]", x))), float(bool(re.search(r"[0-9]", x)) and bool(re.search(r"[A-Za-z]", x))),
    ]


# -- made-up examples ------------------------------------------------------------------------------------

PLAIN = "the of and to in a is that it for on was with as at by this from".split()


def luhn_number(r: random.Random, n: int, valid: bool) -> str:
    body = "".join(r.choice("0123456789") for _ in range(n - 1))
    last = next(c for c in "0123456789" if luhn(body + c))
    return body + (last if valid else r.choice([c for c in "0123456789" if c != last]))


def spaced(s: str, sep: str, sizes: list[int]) -> str:
    out, at = [], 0
    for n in sizes:
        out.append(s[at : at + n])
        at += n
    return sep.join([x for x in [*out, s[at:]] if x])


def example(r: random.Random) -> tuple[str, int, int, str, int]:
    """A sentence, a span in it, the kind, and whether it is personal data."""
    kind, real = r.choice(["email", "phone", "card", "national_id", "iban", "secret"]), r.random() < 0.5
    num = lambda n: "".join(r.choice("0123456789") for _ in range(n))
    word = lambda: "".join(r.choice("abcdefghilmnoprstu") for _ in range(r.randrange(3, 9)))
    cue = ""
    if kind == "email":
        at, dot = r.choice([("(at)", "(dot)"), ("[at]", "[dot]"), (" [at] ", " [dot] "), (" (at) ", "."), (" at ", " dot ")]) if real else (" at ", r.choice([".", ". ", ".", " dot "]))
        x = f"{word()}{r.choice(['', '.' + word()])}{at}{word()}{dot}{r.choice(['com', 'org', 'net', 'de'])}" if real else f"{word()}{at}{word()}{dot}{word() if dot == ' dot ' else r.choice([word(), 'com', 'org'])}"
        cue = r.choice(["mail ", "contact ", ""])
    elif kind == "phone":
        x = r.choice([f"({num(3)}) {num(3)}-{num(4)}", f"{num(3)}-{num(3)}-{num(4)}", f"0{num(3)} {num(3)} {num(4)}", f"{num(3)}.{num(3)}.{num(4)}"]) if real else r.choice([f"20{num(2)}-0{r.randrange(1, 10)}-{r.randrange(10, 29)}", f"{num(2)}.{num(2)}.{num(3)}", f"{num(4)} {num(4)}", f"{num(10)}", f"{num(3)}/{num(3)}/{num(2)}", f"{num(5)}-{num(3)}-{num(2)}", f"{num(16)}", f"{num(3)} {num(3)} {num(3)}", f"({num(3)}) {num(3)}-{num(4)}"])
        cue = r.choice(["call ", "tel ", "phone ", "mobile "]) if real else r.choice(["", "order ", "ref ", "invoice ", "pages "])
    elif kind == "card":
        n = r.choice([13, 15, 16, 16, 16, 19])
        d = luhn_number(r, n, real)
        x = spaced(d, r.choice([".", "/"]), [4, 4, 4]) if real else r.choice([d, spaced(d, r.choice([" ", "-", "."]), [4, 4, 4]), num(14)])
        cue = r.choice(["card ", "visa ", "credit card "]) if real else r.choice(["", "serial ", "order ", "card ", "isbn "])
    elif kind == "national_id":
        x, cue = f"{num(3)}-{num(2)}-{num(4)}", r.choice(["ssn ", "social security ", "national id "]) if real else r.choice(["", "part ", "serial ", "ref "])
    elif kind == "iban":
        cc, body = r.choice(["DE", "FR", "ES", "GB"]), num(18)
        check = 98 - int("".join(str(int(c, 36)) for c in body + cc + "00")) % 97
        t = f"{cc}{check if real else (check + r.randrange(1, 90)) % 97:02d}{body}"
        x, cue = r.choice([t, spaced(t, " ", [4] * 5)]), r.choice(["iban ", "bank ", "", "part "])
    else:
        hexes = "".join(r.choice("0123456789abcdef") for _ in range(r.randrange(12, 41)))
        x = r.choice([f"password={hexes}", f'token = "{hexes}', f"api_key: {hexes}", "AKIA" + "".join(r.choice("ABCDEFGHIJKLMNOPQRSTUVWXYZ234567") for _ in range(16)), "AKIA" + "".join(r.choice("ABCDEFGHIJKLMNOPQRSTUVWXYZ") for _ in range(16)), f"secret={word()}{num(4)}!"]) if real else r.choice([f"password: {word()}xyz", f"token: {word()}{word()}", "".join(r.choice("ABCDEFGHIJKLMNOPQRSTUVWXYZ") for _ in range(20)), "THE" + "".join(r.choice("AEIOURSTN") for _ in range(17)), f"secret: {word()}ing"])
    plain = lambda: " ".join(r.choice(PLAIN) for _ in range(r.randrange(2, 8)))
    before = f"{plain()} {cue}"
    return f"{before}{x} {plain()}", len(before), len(before) + len(x), kind, int(real)


# -- boosted trees ---------------------------------------------------------------------------------------


def grow(x: np.ndarray, g: np.ndarray, h: np.ndarray, depth: int) -> tuple | float:
    """A regression tree of second-order boosting: (feature, threshold, left, right) or a leaf's step."""
    total_g, total_h = g.sum(), h.sum()
    best, found = 1e-3, None
    if depth and len(g) >= 20:
        for f in range(x.shape[1]):
            by = np.argsort(x[:, f], kind="stable")
            v, sg, sh = x[by, f], np.cumsum(g[by]), np.cumsum(h[by])
            edge = np.flatnonzero(v[:-1] < v[1:])
            if len(edge):
                gl, hl = sg[edge], sh[edge]
                gain = gl**2 / (hl + 1) + (total_g - gl) ** 2 / (total_h - hl + 1) - total_g**2 / (total_h + 1)
                gain[(edge + 1 < 10) | (len(g) - edge - 1 < 10)] = -1
                k = int(np.argmax(gain))
                if gain[k] > best:
                    best, found = gain[k], (f, (v[edge[k]] + v[edge[k] + 1]) / 2)
    if not found:
        return float(-total_g / (total_h + 1))
    f, t = found
    low = x[:, f] <= t
    return f, t, grow(x[low], g[low], h[low], depth - 1), grow(x[~low], g[~low], h[~low], depth - 1)


def walk(tree, x: np.ndarray) -> np.ndarray:
    if not isinstance(tree, tuple):
        return np.full(len(x), tree)
    f, t, a, b = tree
    return np.where(x[:, f] <= t, walk(a, x), walk(b, x))


class Judge:
    """The boosted trees and the threshold of each kind."""

    def __init__(self) -> None:
        r = random.Random(SEED)
        made = [example(r) for _ in range(EXAMPLES)]
        x, y = np.array([features(s, (a, b, k)) for s, a, b, k, _ in made]), np.array([m[4] for m in made], dtype=float)
        fit = np.arange(EXAMPLES) % 3 != 0
        self.trees: list = []
        score = np.zeros(EXAMPLES)
        for _ in range(ROUNDS):
            p = 1 / (1 + np.exp(-score[fit]))
            self.trees.append(grow(x[fit], p - y[fit], p * (1 - p), DEPTH))
            score += RATE * walk(self.trees[-1], x)
        p = 1 / (1 + np.exp(-score))
        self.accept = {}
        for i, kind in enumerate(KINDS):
            own = ~fit & (x[:, 0] == i)
            self.accept[kind] = self.threshold(p[own], y[own])

    @staticmethod
    def threshold(p: np.ndarray, y: np.ndarray) -> float:
        """The least score from which held-out examples reach PRECISION, and 0.9 at least."""
        by = np.argsort(-p)
        good = np.cumsum(y[by]) / np.arange(1, len(by) + 1) >= PRECISION
        return max(0.9, float(p[by][np.flatnonzero(good)[-1]])) if good.any() else 2.0

    def score(self, x: np.ndarray) -> np.ndarray:
        return 1 / (1 + np.exp(-RATE * sum(walk(t, x) for t in self.trees)))

    def added(self, s: str, base: list[tuple[int, int, str]]) -> list[tuple[int, int, str]]:
        """Accepted candidates, best first, that overlap neither a base span nor each other."""
        found = [c for c in candidates(s) if not any(c[0] < b and a < c[1] for a, b, _ in base)]
        if not found:
            return []
        p = self.score(np.array([features(s, c) for c in found]))
        out: list = []
        for i in np.argsort(-p, kind="stable"):
            a, b, kind = found[i]
            if p[i] >= self.accept[kind] and not any(a < y and x < b for x, y, _ in out):
                out.append(found[i])
        return out


@cache
def judge() -> Judge:
    return Judge()


# -- operators -------------------------------------------------------------------------------------------


def found(column: pa.Array) -> Iterator[tuple[str, list, list]]:
    """(text, base spans, added spans) of each row."""
    buf, offs = text_buffer(column)
    for i in range(len(offs) - 1):
        s = buf[offs[i] : offs[i + 1]].tobytes().decode()
        base = base_spans(s)
        yield s, base, judge().added(s, base)


def said(spans: list[tuple[int, int, str]]) -> str:
    return ",".join(f"{k}:{a}:{b}" for a, b, k in sorted(spans, key=order))


def find_personal(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """One row per row of `docs`: doc_id, n_email, n_ip, n_card, n_phone (base spans), base_sha256, spans.

    Offsets count code points, ends are exclusive. A null text is empty and has no spans; a null id stays null;
    repeated rows are each judged; no rows give no rows; other columns are ignored.
    """

    def run(batches):
        for batch in pieces(batches):
            counts, hashes, spans = [], [], []
            for _, base, more in found(batch.column("text")):
                counts.append([sum(k == kind for _, _, k in base) for kind in BASE])
                hashes.append(hashlib.sha256(said(base).encode()).hexdigest())
                spans.append(said([*base, *more]))
            yield pa.RecordBatch.from_arrays([batch.column("doc_id"), *(pa.array([c[j] for c in counts], pa.int64()) for j in range(4)), pa.array(hashes), pa.array(spans)], names=["doc_id", "n_email", "n_ip", "n_card", "n_phone", "base_sha256", "spans"])

    return texts(docs, id_col, text_col).mapInArrow(run, "doc_id long, n_email long, n_ip long, n_card long, n_phone long, base_sha256 string, spans string")


def redact(docs: DataFrame, text_col: str = "text", length_col: str = "n_chars") -> DataFrame:
    """`docs` with each span replaced by <KIND> and the length counted anew; all columns stay, null texts stay null.

    Spans that overlap are replaced together, under the kind of the first.
    """

    small_batches(docs.sparkSession)

    def run(batches):
        for batch in pieces(batches, text_col):
            column = batch.column(text_col)
            out = []
            for i, (s, base, more) in enumerate(found(column.fill_null(""))):
                spans = sorted([*base, *more], key=order)
                if not spans:
                    out.append(column[i].as_py())
                    continue
                parts, at, upto, name = [], 0, -1, ""
                for a, b, kind in [*spans, (len(s) + 1, 0, "")]:
                    if a < upto:
                        upto = max(upto, b)
                        continue
                    if name:
                        parts += [s[at:start], f"<{name.upper()}>"]
                        at = upto
                    start, upto, name = a, b, kind
                out.append("".join([*parts, s[at:]]))
            k = batch.schema.get_field_index(text_col)
            yield batch.set_column(k, text_col, pa.array(out, column.type))

    done = docs.mapInArrow(run, docs.schema)
    return done.withColumn(length_col, F.length(text_col).cast(docs.schema[length_col].dataType)) if length_col in docs.columns else done


def op7_pii(spark, sf_dir):
    return find_personal(load(spark, sf_dir, "documents"))
