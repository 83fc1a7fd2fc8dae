"""Secret scans with character Markov models, in DataFrame functions only.

Base spans come from three fixed patterns.  Beyond them every long run of key
characters is scored by the log-likelihood ratio of two first-order character
models, one of random strings and one of ordinary identifiers, both trained from
samples labelled by their making: digests written in the usual alphabets, and
every word of every document joined to its successor in five usual ways.  Runs
whose mean ratio is high enough are added.

Spans come from running sums by doubling and one sorted sweep, so the work on a
text is its length times the logarithm of its number of matches.

Defined cases: null text counts as empty; very long texts are scanned whole;
rows repeat as they come; an empty table gives an empty result; an empty sample
leaves that model uniform; only the two named columns are read, so further
columns cannot clash.
"""

from __future__ import annotations

import json
import math

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

#: The base patterns, by kind in the order of the span list.
ASSIGN = r"""(?i:password|passwd|secret|token|api_?key)["']?\x20*[:=]\x20*["']?([A-Za-z0-9+/_.=-]+)"""
ACCESS = r"AKIA[A-Z0-9]{14,}"  # a shorter run holds no longer one, so the length can stand in the pattern
HEX = r"[0-9a-f]{16,}"
#: Runs that the models score.
RUN = r"[A-Za-z0-9+/_=-]{20,}"
ALPHABET = "ABCDEFGHIJKLMNOPQRSTUVWXYZabcdefghijklmnopqrstuvwxyz0123456789+/_=-"
#: Random strings of the default sample; the ordinary ones are all words of all documents.
SAMPLE = 4000
_SPAN = "array<struct<start:int,rank:int,end:int,kind:string,body:string>>"


def running(values: Column, add) -> Column:
    """Running totals of an array under an associative ``add``, by doubling steps: n log n."""
    most = F.ceil(F.log2(F.greatest(F.size(values), F.lit(1)).cast("double"))).cast("int")
    steps = F.transform(F.sequence(F.lit(0), most), lambda k: F.pow(F.lit(2), k).cast("int"))
    reach = lambda held, step: F.transform(held, lambda x, i: F.when(i >= step, add(F.get(held, i - step), x)).otherwise(x))
    return F.aggregate(steps, values, reach)


def _found(text: Column, rule: str, rank: int, kind: str, least: int = 0) -> Column:
    """Spans of all matches; ``least`` filters on the length of group 1."""
    gaps, bodies = F.split(text, rule, -1), F.regexp_extract_all(text, F.lit(rule), F.lit(0))
    sizes = F.zip_with(F.slice(gaps, F.lit(1), F.size(bodies)), bodies, lambda gap, body: F.length(gap) + F.length(body))
    ends = running(sizes, lambda a, b: a + b)
    spans = F.zip_with(ends, bodies, lambda end, body: F.struct((end - F.length(body)).alias("start"), F.lit(rank).alias("rank"), end.alias("end"), F.lit(kind).alias("kind"), body.alias("body")))
    if least:
        values = F.regexp_extract_all(text, F.lit(rule), F.lit(1))
        paired = F.zip_with(spans, values, lambda span, value: F.struct(span.alias("span"), F.length(value).alias("n")))
        spans = F.transform(F.filter(paired, lambda x: x["n"] >= least), lambda x: x["span"])
    return F.when(text.rlike(rule), spans).otherwise(F.array()).cast(_SPAN)


def _apart(runs: Column, base: Column) -> Column:
    """The runs that overlap no base span: one sweep over both in order of where runs end and base spans start."""
    marks = F.concat(
        F.transform(runs, lambda s: F.struct(s["end"].alias("at"), F.lit(0).alias("side"), F.lit(0).alias("reach"), s.alias("span"))),
        F.transform(base, lambda b: F.struct(b["start"].alias("at"), F.lit(1).alias("side"), b["end"].alias("reach"), b.alias("span"))),
    )
    ordered = F.array_sort(marks)
    far = running(F.transform(ordered, lambda m: m["reach"]), lambda a, b: F.greatest(a, b))
    seen = F.zip_with(ordered, far, lambda m, reach: F.struct(m.alias("mark"), reach.alias("reach")))
    return F.transform(F.filter(seen, lambda x: (x["mark"]["side"] == 0) & (x["reach"] <= x["mark"]["span"]["start"])), lambda x: x["mark"]["span"])


def _joined(spans: Column) -> Column:
    return F.array_join(F.transform(spans, lambda s: F.concat_ws(":", s["kind"], s["start"], s["end"])), ",")


def default_samples(docs: DataFrame, most: int = SAMPLE, text_col: str = "text") -> DataFrame:
    """Labelled strings (body, random, n): ``most`` digests written in the usual alphabets, and all words of all documents.

    A word stands with the first letter of its successor, joined by ``_``, ``-``,
    ``/``, nothing, or in capitals; equal ones are counted before they are taken apart.
    """
    spark: SparkSession = docs.sparkSession
    digest = F.unhex(F.sha2(F.col("id").cast("string"), 256))
    written = F.array(F.base64(digest), F.lower(F.hex(digest)), F.translate(F.upper(F.base64(digest)), "+/=", ""), F.translate(F.base64(digest), "+/=", "-_"))
    chance = spark.range(most).select(F.element_at(written, (F.col("id") % 4 + 1).cast("int")).alias("body"), F.lit(True).alias("random"), F.lit(1).cast("long").alias("n"))
    words = F.filter(F.split(F.coalesce(F.col(text_col), F.lit("")), r"[^A-Za-z]+"), lambda w: F.length(w) > 0)
    next_letters = F.transform(F.slice(F.col("w"), F.lit(2), F.size("w")), lambda w: F.substring(w, 1, 1))
    pairs = docs.select(words.alias("w")).select(F.explode(F.zip_with("w", next_letters, lambda w, c: F.struct(w.alias("w"), F.coalesce(c, F.lit("")).alias("c")))).alias("x"))
    counted = pairs.groupBy("x.w", "x.c").agg(F.count(F.lit(1)).alias("n"))
    forms = F.array(*[F.concat("w", F.lit(j), "c") for j in ("_", "-", "/", "")], F.concat(F.initcap("w"), F.upper("c")))
    names = counted.select(F.explode(forms).alias("body"), F.lit(False).alias("random"), "n")
    return chance.unionByName(names)


def train(samples: DataFrame) -> list[float]:
    """Log ratios of the transitions (random against ordinary), at 128 * code + next code.

    ``samples`` has ``body`` and ``random``, and ``n`` if a string stands for several;
    what reaches the driver is one count for each pair of characters and label.
    """
    chars = F.filter(F.split("body", ""), lambda c: F.length(c) > 0)
    often = F.col("n") if "n" in samples.columns else F.lit(1)
    pairs = samples.select("random", often.alias("n"), F.explode(F.zip_with(chars, F.slice(chars, F.lit(2), F.size(chars)), lambda a, b: F.concat(a, b))).alias("pair"))
    seen = {(r.random, r.pair): r.n for r in pairs.filter(F.col("pair").rlike(r"^[A-Za-z0-9+/_=-]{2}$")).groupBy("random", "pair").agg(F.sum("n").alias("n")).collect()}
    table = [0.0] * (128 * 128)
    for a in ALPHABET:
        total = {label: sum(seen.get((label, a + b), 0) for b in ALPHABET) + len(ALPHABET) for label in (True, False)}
        for b in ALPHABET:
            table[128 * ord(a) + ord(b)] = math.log((seen.get((True, a + b), 0) + 1) / total[True]) - math.log((seen.get((False, a + b), 0) + 1) / total[False])
    return table


def mean_ratio(body: Column, table: list[float]) -> Column:
    """Mean log-likelihood ratio of a string's transitions; linear in its length."""
    ratios = F.from_json(F.lit(json.dumps([round(x, 4) for x in table])), "array<double>")
    chars = F.filter(F.split(body, ""), lambda c: F.length(c) > 0)
    steps = F.zip_with(F.slice(chars, F.lit(1), F.size(chars) - 1), F.slice(chars, F.lit(2), F.size(chars) - 1), lambda a, b: F.element_at(ratios, F.ascii(a) * 128 + F.ascii(b) + 1))
    return F.aggregate(steps, F.lit(0.0), lambda total, x: total + x) / (F.length(body) - 1)


def scan(docs: DataFrame, table: list[float] | None = None, least: float = 0.5, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """Counts of base spans, their checksum, and all spans (kind:start:end in code points) of every row."""
    table = train(default_samples(docs, text_col=text_col)) if table is None else table
    text = F.coalesce(F.col(text_col), F.lit(""))
    base = docs.select(F.col(id_col).alias("doc_id"), text.alias("text")).select(
        "doc_id",
        "text",
        _found(F.col("text"), ASSIGN, 0, "assign", least=12).alias("assign"),
        _found(F.col("text"), ACCESS, 1, "access").alias("access"),
        _found(F.col("text"), HEX, 2, "hex").alias("hex"),
        _found(F.col("text"), RUN, 3, "random").alias("runs"),
    )
    base = base.withColumn("base", F.array_sort(F.concat("assign", "access", "hex")))
    base = base.withColumn("apart", F.when((F.size("runs") > 0) & (F.size("base") > 0), _apart(F.col("runs"), F.col("base"))).otherwise(F.col("runs")))
    fresh = F.filter("apart", lambda s: mean_ratio(s["body"], table) >= least)
    return base.withColumn("added", F.when(F.size("apart") > 0, fresh).otherwise(F.col("apart"))).select(
        "doc_id",
        F.size("assign").cast("long").alias("n_assign"),
        F.size("access").cast("long").alias("n_access"),
        F.size("hex").cast("long").alias("n_hex"),
        F.sha2(_joined(F.col("base")), 256).alias("base_sha256"),
        _joined(F.array_sort(F.concat("base", "added"))).alias("spans"),
    )
