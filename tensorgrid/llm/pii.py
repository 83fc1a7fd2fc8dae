"""Personal data by weak supervision: labelers vote, EM weighs them, a classifier decides.

Base spans come from fixed patterns and always stay.  Further candidates (local
telephone numbers, social-security-like numbers, bank account numbers, person
names) are voted on by regular-expression, gazetteer, context and checksum
labelers, each for, against or silent.  The counts of vote patterns over all
documents (a bounded table) feed an expectation-maximisation estimate of every
labeler's reliability; its posteriors then train a logistic span classifier on
the votes and on what no labeler sees: the span's length, separators, repeated
digits, and the characters and words around it.  That classifier decides.

Texts are read once: spans, votes and features are written, the classifier is
fitted on and applied to what was written.

Defined cases: null text counts as empty; very long texts are scanned whole, in
time that grows with their length and the logarithm of their number of spans;
rows repeat as they come; an empty table gives an empty result; only two columns
are read.
"""

from __future__ import annotations

import bisect
import hashlib
import itertools
import re
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import materialise

#: Base kinds in the order of the span list, then the added kinds.
BASE_KINDS = ("email", "ip", "card", "phone")
MORE_KINDS = ("tel", "ssn", "iban", "name")
KINDS = {k: n for n, k in enumerate((*BASE_KINDS, *MORE_KINDS))}

_LOCAL_PART = re.compile(r"[A-Za-z0-9._%+-]*\Z")
_DOMAIN = re.compile(r"[A-Za-z0-9-]+(?:\.[A-Za-z0-9-]+)+")
_DOTTED = re.compile(r"(?<![0-9])[0-9]+(?:\.[0-9]+){3,}")
_DIGITS = re.compile(r"[0-9](?:[\x20-]?[0-9])+")
_PHONE = re.compile(r"\+[0-9][\x20().0-9-]+[0-9]")
_LOCAL_CHARS = frozenset("ABCDEFGHIJKLMNOPQRSTUVWXYZabcdefghijklmnopqrstuvwxyz0123456789._%+-")

_TEL = re.compile(r"(?<![0-9A-Za-z.+-])(?:\([0-9]{3}\)\x20?|[0-9]{3}[\x20.-])[0-9]{3}[.-][0-9]{4}(?![0-9A-Za-z])")
_SSN = re.compile(r"(?<![0-9A-Za-z-])[0-9]{3}-[0-9]{2}-[0-9]{4}(?![0-9A-Za-z-])")
_IBAN = re.compile(r"(?<![0-9A-Za-z])[A-Z]{2}[0-9]{2}[A-Z0-9]{11,30}(?![0-9A-Za-z])")
#: Looks ahead, so that every pair of neighbouring words is a candidate, also those that share a word.
_NAME = re.compile(r"(?<![^\W_])(?=([A-Z][a-z]{1,20}\x20[A-Z][a-z]{1,20})(?![^\W_]))")

#: Common given names, country codes of account numbers, words of context.
GIVEN_NAMES = frozenset(
    """Aaron Adam Adrian Agnes Alan Albert Alejandro Alexander Alice Amanda Amy Ana Andrea Andreas Andrew Angela Anna Anne Anthony Antoine
    Antonio Arthur Barbara Benjamin Bernard Brian Camille Carlos Carmen Caroline Catherine Cecile Charles Charlotte Chloe Christian Christine
    Christopher Claire Claudia Daniel David Deborah Diana Diego Dominique Edward Elena Elisabeth Elizabeth Emily Emma Eric Eva Fernando
    Francisco Francois Frank Franz Gabriel George Gerard Hannah Hans Heinrich Helen Helga Henri Ines Isabel Jack Jacob Jacques James Jane
    Javier Jean Jennifer Jessica Joachim Johann John Jonathan Jorge Jose Joseph Juan Judith Julia Julien Karen Karin Karl Katharina Kevin
    Klaus Laura Lena Leon Linda Lisa Louis Louise Lucas Lucia Luis Manuel Marco Margaret Maria Marie Mark Markus Martin Mary Matthew Michael
    Miguel Monica Nancy Nathalie Nicolas Nicole Olivia Oliver Pablo Patricia Patrick Paul Pedro Peter Philipp Philippe Pierre Rachel Rafael
    Ralf Rebecca Richard Robert Rosa Ruth Samuel Sandra Sara Sarah Sebastian Sergio Simon Sofia Sophie Stefan Stephanie Stephen Steven Susan
    Teresa Thomas Timothy Ulrich Ursula Victor Victoria Vincent Werner William Wolfgang""".split()
)
ACCOUNT_LENGTHS = {"AT": 20, "BE": 16, "CH": 21, "CZ": 24, "DE": 22, "DK": 18, "ES": 24, "FI": 18, "FR": 27, "GB": 22, "IE": 22, "IT": 27, "LU": 20, "NL": 18, "NO": 15, "PL": 28, "PT": 25, "SE": 24}
_CONTEXT = {
    "tel": re.compile(r"(?i)\b(?:call|phone|tel|telephone|mobile|cell|fax|dial|contact|reach)\b"),
    "ssn": re.compile(r"(?i)\b(?:ssn|social|security|insurance|taxpayer)\b"),
    "iban": re.compile(r"(?i)\b(?:iban|account|bank|transfer|konto|compte|cuenta)\b"),
    "name": re.compile(r"(?i)\b(?:mr|mrs|ms|dr|name|dear|contact|signed|sincerely|regards)\b"),
}
#: Labelers in the order of their votes.
LABELERS = ("pattern", "gazetteer", "context", "checksum", "variety", "neighbour")


def luhn(digits: str) -> bool:
    total = 0
    for k, ch in enumerate(reversed(digits)):
        d = ord(ch) - 48
        total += (d if k % 2 == 0 else d * 2 - 9 * (d > 4))
    return total % 10 == 0


def emails(text: str) -> list[tuple[int, int]]:
    """Leftmost non-overlapping matches, found from each at-sign outwards."""
    found, done, at = [], 0, text.find("@")
    while at >= 0:
        begin = at
        while begin > done and text[begin - 1] in _LOCAL_CHARS:
            begin -= 1
        m = _DOMAIN.match(text, at + 1) if begin < at else None
        if m:
            found.append((begin, m.end()))
            done = m.end()
        else:
            done = max(done, at + 1)
        at = text.find("@", max(at + 1, done))
    return found


def addresses(text: str) -> list[tuple[int, int]]:
    """Dotted quadruples: of a longer chain the first four parts match, then the next four."""
    found = []
    for m in _DOTTED.finditer(text):
        parts, begin = m.group().split("."), m.start()
        for k in range(0, len(parts) - 3, 4):
            four = parts[k : k + 4]
            end = begin + sum(map(len, four)) + 3
            if all(len(p.lstrip("0")) <= 3 and int(p.lstrip("0") or 0) <= 255 for p in four):
                found.append((begin, end))
            begin = end + 1
    return found


def base_spans(text: str) -> list[tuple[int, int, str]]:
    """(start, end, kind) of all base matches that hold, by start and kind."""
    found = [(a, b, "email") for a, b in emails(text)] if "@" in text else []
    found += [(a, b, "ip") for a, b in addresses(text)]
    for m in _DIGITS.finditer(text):
        if m.end() - m.start() >= 14:
            digits = re.sub(r"[\x20-]", "", m.group())
            if 14 <= len(digits) <= 19 and luhn(digits):
                found.append((m.start(), m.end(), "card"))
    if "+" in text:
        found += [(m.start(), m.end(), "phone") for m in _PHONE.finditer(text) if 10 <= sum("0" <= c <= "9" for c in m.group()) <= 15]
    return sorted(found, key=lambda s: (s[0], KINDS[s[2]]))


def candidates(text: str, base: list[tuple[int, int, str]]) -> list[tuple[int, int, str, tuple[int, ...]]]:
    """(start, end, kind, votes) of all further candidates outside the base spans; those of names may overlap."""
    found = []
    starts = [a for a, _, _ in base]
    reach = list(itertools.accumulate((b for _, b, _ in base), max))  # how far the base spans up to each one go
    for kind, rule in (("tel", _TEL), ("ssn", _SSN), ("iban", _IBAN), ("name", _NAME)):
        for m in rule.finditer(text):
            begin, end = m.span(rule.groups)
            before = bisect.bisect_left(starts, end)
            if not before or reach[before - 1] <= begin:
                found.append((begin, end, kind, votes(text, begin, end, kind)))
    return found


def votes(text: str, begin: int, end: int, kind: str) -> tuple[int, ...]:
    """Each labeler's vote: 1 for, -1 against, 0 silent."""
    body = text[begin:end]
    digits = re.sub(r"[^0-9]", "", body)
    before, after = text[max(0, begin - 40) : begin], text[end : end + 40]
    if kind == "tel":
        own = (1 if body[0] == "(" else 0, 1 if digits[0] in "23456789" and digits[3] in "23456789" else -1, 1 if digits[3:6] == "555" else 0)
    elif kind == "ssn":
        own = (1, 0, -1 if digits[:3] in ("000", "666") or digits[0] == "9" or digits[3:5] == "00" or digits[5:] == "0000" else 1)
    elif kind == "iban":
        number = int("".join(str(int(c, 36)) for c in body[4:] + body[:4]))
        own = (0, 1 if ACCOUNT_LENGTHS.get(body[:2]) == len(body) else -1, 1 if number % 97 == 1 else -1)
    else:
        own = (0, 1 if body.split("\x20")[0] in GIVEN_NAMES else -1, 0)
    context = 1 if _CONTEXT[kind].search(before) else (0 if kind != "name" else -1)
    variety = (1 if len(set(digits)) >= 4 else -1) if kind != "name" else 0
    neighbour = 1 if "@" in after or re.search(r"\+[0-9]", after) else 0
    return (own[0], own[1], context, own[2], variety, neighbour)


def estimate(patterns: dict[tuple[int, ...], float], rounds: int = 50) -> tuple[float, np.ndarray, dict[tuple[int, ...], float]]:
    """Class share, vote tables (labeler, class, vote + 1) and each pattern's posterior, by expectation-maximisation from vote counts.

    A labeler is taken to be no worse than chance: votes for must be likelier in
    the class and votes against outside it.  One that the data say otherwise of
    gets the same table in both, so the classes cannot change places.
    """
    keys = sorted(patterns)
    if not keys:
        return 0.5, np.full((len(LABELERS), 2, 3), 1 / 3), {}
    v = np.array(keys) + 1
    n = np.array([patterns[k] for k in keys], dtype=float)
    post = np.clip(0.5 + 0.15 * (v - 1).sum(axis=1), 0.05, 0.95)  # start: the balance of votes
    share, tables = 0.5, np.empty((v.shape[1], 2, 3))
    for _ in range(rounds):
        share = float(np.clip((n * post).sum() / n.sum(), 0.01, 0.99))
        for j in range(v.shape[1]):
            for c, weight in ((0, n * (1 - post)), (1, n * post)):
                seen = np.bincount(v[:, j], weights=weight, minlength=3) + 0.5
                tables[j, c] = seen / seen.sum()
            if tables[j, 1, 2] < tables[j, 0, 2] or tables[j, 1, 0] > tables[j, 0, 0]:
                seen = np.bincount(v[:, j], weights=n, minlength=3) + 0.5
                tables[j] = seen / seen.sum()
        log = np.log(tables)
        odds = np.log(share / (1 - share)) + sum(log[j, 1, v[:, j]] - log[j, 0, v[:, j]] for j in range(v.shape[1]))
        post = 1 / (1 + np.exp(-np.clip(odds, -30, 30)))
    return share, tables, dict(zip(keys, post.tolist(), strict=True))


#: Number of values of each span feature, in the order that :func:`shape` gives them.
SHAPES = (8, 5, 5, 4, 16, 2, 2, 4)
WIDTH = 1 + len(MORE_KINDS) + 2 * len(LABELERS) + sum(SHAPES)


def _class(ch: str) -> int:
    """0 no character, 1 white space, 2 letter, 3 digit, 4 anything else."""
    return 0 if not ch else 1 if ch.isspace() else 2 if ch.isalpha() else 3 if ch.isdigit() else 4


def shape(text: str, begin: int, end: int) -> tuple[int, ...]:
    """Features of a span that no labeler votes on: length, neighbours, repeated digits, separators, sentence start, a capital before, last word's length."""
    body, before = text[begin:end], text[max(0, begin - 25) : begin]
    runs = max((len(m.group()) for m in re.finditer(r"([0-9])\1*", body)), default=0)
    marks = sum((mark in body) << k for k, mark in enumerate("\x20.-("))
    words = before.split()
    opened = not words or words[-1][-1] in ".!?:"
    capital = bool(words) and words[-1][0].isupper()
    last = len(re.split(r"[\x20.-]", body)[-1])
    return (min((end - begin) // 4, 7), _class(text[begin - 1 : begin]), _class(text[end : end + 1]), min(runs, 3), marks, int(opened), int(capital), min(last // 3, 3))


def features(kind: str, vote: tuple[int, ...], seen: tuple[int, ...]) -> np.ndarray:
    """Kind, each vote split in for and against, and each span feature, as zeros and ones."""
    x = np.zeros(WIDTH)
    x[0] = 1
    x[1 + MORE_KINDS.index(kind)] = 1
    at = 1 + len(MORE_KINDS)
    for j, s in enumerate(vote):
        if s:
            x[at + 2 * j + (s < 0)] = 1
    at += 2 * len(LABELERS)
    for size, value in zip(SHAPES, seen, strict=True):
        x[at + value] = 1
        at += size
    return x


_CANDIDATE = "struct<start:int,end:int,mid:int,kind:string,votes:array<int>,shape:array<int>>"
_SCANNED = f"doc_id long, n_email long, n_ip long, n_card long, n_phone long, base_sha256 string, base string, more array<{_CANDIDATE}>"


def _scan_rows(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    kind_of = pa.list_(pa.struct([("start", pa.int32()), ("end", pa.int32()), ("mid", pa.int32()), ("kind", pa.string()), ("votes", pa.list_(pa.int32())), ("shape", pa.list_(pa.int32()))]))
    for batch in batches:
        columns: list[list] = [[] for _ in range(7)]
        for text in batch.column(1):
            body = text.as_py() or ""
            base = base_spans(body)
            for k, name in enumerate(BASE_KINDS):
                columns[k].append(sum(s[2] == name for s in base))
            columns[4].append(hashlib.sha256(_span_text(base).encode()).hexdigest())
            columns[5].append(_span_text(base))
            columns[6].append([{"start": a, "end": b, "mid": body.index("\x20", a) + 1 if kind == "name" else b, "kind": kind, "votes": list(vote), "shape": list(shape(body, a, b))} for a, b, kind, vote in candidates(body, base)])
        yield pa.RecordBatch.from_arrays([batch.column(0), *(pa.array(c, pa.int64()) for c in columns[:4]), *(pa.array(c, pa.string()) for c in columns[4:6]), pa.array(columns[6], kind_of)], names=["doc_id", "n_email", "n_ip", "n_card", "n_phone", "base_sha256", "base", "more"])


def scan(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """Base spans and all further candidates of every row, with votes and span features."""
    return docs.select(F.col(id_col).alias("doc_id"), F.col(text_col).alias("text")).mapInArrow(_scan_rows, _SCANNED)


def fit(scanned: DataFrame, rounds: int = 12, ridge: float = 1.0) -> np.ndarray:
    """The span classifier, from the candidates of all documents.

    Estimation needs one count for each kind and vote pattern.  The classifier is
    fitted by Newton steps; a step is one pass over the table of distinct
    candidates, and sends one number for each pair of features to the driver.
    """
    spans = scanned.select(F.explode("more").alias("s")).select("s.kind", "s.votes", "s.shape")
    counted = materialise(spans.groupBy("kind", "votes", "shape").agg(F.count(F.lit(1)).alias("n")), "candidates")
    by_kind: dict[str, dict[tuple[int, ...], float]] = {}
    for r in counted.groupBy("kind", "votes").agg(F.sum("n").alias("n")).collect():  # at most 4 kinds of 3 ** 6 patterns
        by_kind.setdefault(r.kind, {})[tuple(r.votes)] = float(r.n)
    post = {(kind, vote): y for kind, patterns in by_kind.items() for vote, y in estimate(patterns)[2].items()}
    w = np.zeros(WIDTH)
    if not post:
        return w
    for _ in range(rounds):
        found = counted.mapInArrow(_moments(w, post), "place int, x double").groupBy("place").agg(F.sum("x").alias("x")).collect()  # WIDTH + WIDTH ** 2 rows
        flat = np.zeros(WIDTH + WIDTH * WIDTH)
        for r in found:
            flat[r.place] = r.x
        step = np.linalg.solve(flat[WIDTH:].reshape(WIDTH, WIDTH) + ridge * np.eye(WIDTH), flat[:WIDTH] - ridge * w)
        w = w + step
        if np.abs(step).max() < 1e-4:
            break
    return w


def _moments(w: np.ndarray, post: dict[tuple[str, tuple[int, ...]], float]):
    """Gradient and curvature of the likelihood at ``w``, summed over a task, as (place, value)."""

    def sums(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        grad, curve = np.zeros(len(w)), np.zeros((len(w), len(w)))
        for batch in batches:
            rows = batch.to_pylist()
            if not rows:
                continue
            x = np.stack([features(r["kind"], tuple(r["votes"]), tuple(r["shape"])) for r in rows])
            n, y = np.array([float(r["n"]) for r in rows]), np.array([post[r["kind"], tuple(r["votes"])] for r in rows])
            p = 1 / (1 + np.exp(-np.clip(x @ w, -30, 30)))
            grad += x.T @ (n * (y - p))
            curve += (x * (n * p * (1 - p))[:, None]).T @ x
        flat = np.concatenate((grad, curve.ravel()))
        at = np.flatnonzero(flat)
        yield pa.RecordBatch.from_arrays([pa.array(at, pa.int32()), pa.array(flat[at])], names=["place", "x"])

    return sums


def apart(names: list[tuple[float, int, int, int]]) -> list[tuple[int, int, str]]:
    """Of (score, start, second word, end) of accepted names those that share no word with a better one; ties go to the earlier."""
    taken: set[int] = set()
    found = []
    for _, begin, mid, end in sorted(names, key=lambda s: (-s[0], s[1])):
        if not {begin, mid} & taken:
            taken |= {begin, mid}
            found.append((begin, end, "name"))
    return found


def _decide_rows(weights: np.ndarray, least: float):
    def decide(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        cut = np.log(least / (1 - least))
        known: dict[tuple, float] = {}
        for batch in batches:
            spans = []
            for base, more in zip(batch.column(1).to_pylist(), batch.column(2).to_pylist(), strict=True):
                kept, names = [], []
                for c in more:
                    key = (c["kind"], tuple(c["votes"]), tuple(c["shape"]))
                    if key not in known:
                        known[key] = float(features(*key) @ weights)
                    if known[key] >= cut:
                        names.append((known[key], c["start"], c["mid"], c["end"])) if c["kind"] == "name" else kept.append((c["start"], c["end"], c["kind"]))
                kept += apart(names)
                if kept:
                    kept += [(int(a), int(b), k) for k, a, b in (s.split(":") for s in base.split(",") if s)]
                    base = _span_text(sorted(kept, key=lambda s: (s[0], KINDS[s[2]])))
                spans.append(base)
            yield pa.RecordBatch.from_arrays([batch.column(0), pa.array(spans, pa.string())], names=["row", "spans"])

    return decide


def _span_text(spans: list[tuple[int, int, str]]) -> str:
    return ",".join(f"{k}:{a}:{b}" for a, b, k in spans)


def find(docs: DataFrame, weights: np.ndarray | None = None, least: float = 0.5, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """Counts of base spans, their checksum, and all spans (kind:start:end in code points) of every row."""
    scanned = scan(docs, id_col, text_col)
    if weights is None:
        scanned = materialise(scanned, "scanned")
        weights = fit(scanned)
    columns = ["doc_id", "n_email", "n_ip", "n_card", "n_phone", "base_sha256"]
    row = F.struct(*columns).alias("row")
    decided = scanned.select(row, "base", "more").mapInArrow(_decide_rows(weights, least), "row struct<doc_id:long,n_email:long,n_ip:long,n_card:long,n_phone:long,base_sha256:string>, spans string")
    return decided.select("row.*", "spans")
