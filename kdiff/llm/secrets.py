"""Secret scan: fixed patterns, and random strings found by a likelihood ratio.

Two character Markov models, of random strings and of ordinary identifiers, are trained
from labelled samples; a run of credential characters is a secret where the mean log
ratio of its character pairs exceeds a threshold. Everything is a DataFrame expression.
"""

from __future__ import annotations

import math

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

#: Fixed patterns, in the order in which equal starts are listed.
ASSIGN = r"""(?i)(password|passwd|secret|token|api_?key)["']?\x20*[:=]\x20*["']?([A-Za-z0-9+/_.=-]+)"""
ACCESS = r"AKIA[A-Z0-9]{16,}"
HEX = r"[0-9a-f]{24,}"
#: A run that the models judge; ``least`` characters and more.
RUN = r"[A-Za-z0-9+/_-]{%d,}"
KINDS = ("assign", "access", "hex", "random")

ALPHABET = "ABCDEFGHIJKLMNOPQRSTUVWXYZabcdefghijklmnopqrstuvwxyz0123456789+/_-"
#: Words of the ordinary identifiers in the default training sample (fixed values).
PLAIN_WORDS = (
    "account active address after alert amount array author base before block border bottom branch bucket buffer build button cache call cancel center change channel "
    "check child class clear client close color column command comment commit config connect content context control copy core count create current cursor data date "
    "default delete detail device dialog display document domain download drive edit element email empty enable encode engine entity error event example export factory "
    "feature field file filter final find first flag folder format frame function gallery general global graph group handle header height history house http image import "
    "index inner input insert instance integer internal invoice item iterator label language last layout left length level library license line link list local location "
    "logger login manager margin mask match member memory menu message method model module mouse name native network number object offset online option order output owner "
    "package page panel parent parser password path pattern payment plugin point policy position prefix price primary process product profile project property provider "
    "query queue random range record region release remove render report request resource response result return review right router sample schedule schema screen search "
    "section select sender sequence server service session setting shape shared simple source split start state static status stream string style submit summary support "
    "system table target task template text theme thread title token tool total transaction transform trigger type update upload user utility valid value vector version "
    "video view visible widget width window work writer there where nothing other interesting question information station nation creation those weather gathering "
    "et que les une pour dans est qui par sur avec der die das und nicht eine sich mit auf von para como los las del con una por mas pero"
)


def labelled_samples(spark: SparkSession, n: int = 6000) -> DataFrame:
    """(value, random): ``n`` digests as hexadecimal, base-64 and upper-case strings, and ``n`` compound identifiers."""
    words = F.split(F.lit(PLAIN_WORDS), " ")
    many = len(PLAIN_WORDS.split())
    digest = F.sha2(F.concat(F.lit("sample"), F.col("id").cast("string")), 256)
    plain64 = F.regexp_replace(F.base64(F.unhex(digest)), "=", "")
    strings = F.when(F.col("id") % 4 == 0, digest).when(F.col("id") % 4 == 1, F.substring(F.upper(plain64), 1, 24)).otherwise(plain64)
    pick = lambda k: F.element_at(words, (F.pmod(F.xxhash64("id", F.lit(k)), F.lit(many)) + 1).cast("int"))
    parts = [pick(k) for k in range(4)]
    camel = F.concat(parts[0], *(F.initcap(p) for p in parts[1:]))
    shapes = [F.concat_ws("_", *parts), camel, F.concat(*parts), F.upper(F.concat_ws("_", *parts)), F.concat_ws("/", *parts), F.concat(F.concat_ws("-", *parts[:3]), F.lit("-"), (F.col("id") % 2100).cast("string"))]
    plain = F.element_at(F.array(*shapes), (F.col("id") % len(shapes) + 1).cast("int"))
    ids = spark.range(n)
    return ids.select(strings.alias("value"), F.lit(True).alias("random")).union(ids.select(plain.alias("value"), F.lit(False).alias("random")))


def train(samples: DataFrame) -> list[float]:
    """Log ratio of each character pair, a square table of ``len(ALPHABET) + 1`` rows.

    Spark counts the pairs of all samples; the driver gets at most two counts for each pair.
    """
    chars = samples.select("random", F.split("value", "").alias("c"))
    pairs = chars.select("random", F.explode(F.arrays_zip(F.slice("c", 1, F.greatest(F.size("c") - 1, F.lit(0))).alias("a"), F.slice("c", 2, F.greatest(F.size("c") - 1, F.lit(0))).alias("b"))).alias("p"))
    counts = {(r.random, r.x, r.y): r.c for r in pairs.select("random", F.expr(f"instr('{ALPHABET}', p.a)").alias("x"), F.expr(f"instr('{ALPHABET}', p.b)").alias("y")).groupBy("random", "x", "y").agg(F.count("*").alias("c")).collect()}
    side = len(ALPHABET) + 1
    totals = {(k, x): sum(counts.get((k, x, y), 0) for y in range(side)) for k in (True, False) for x in range(side)}
    log = lambda k, x, y: math.log((counts.get((k, x, y), 0) + 0.5) / (totals[k, x] + 0.5 * side))
    return [round(log(True, x, y) - log(False, x, y), 4) for x in range(side) for y in range(side)]


def _spans(text: Column, pattern: str, holds) -> Column:
    """array<struct<start, end>> of the matches for which ``holds(match)``; code points from 0, end exclusive.

    Splitting and extracting by one pattern find the same matches; the pieces' lengths give
    their places. Spans gather in runs of up to 64, so many matches cost little more than few.
    """
    matches = F.regexp_extract_all(text, F.lit(pattern), F.lit(0))
    pieces = F.split(text, pattern, -1)
    both = F.arrays_zip(F.transform(F.slice(pieces, 1, F.greatest(F.size(pieces) - 1, F.lit(0))), F.length).alias("skip"), matches.alias("match"))
    none = F.array().cast("array<struct<start:int,end:int>>")
    start = F.struct(F.lit(0).alias("at"), none.alias("few"), F.array().cast("array<array<struct<start:int,end:int>>>").alias("many"))

    def step(acc, x):
        begin = acc["at"] + x["skip"]
        stop = begin + F.length(x["match"])
        full = F.size(acc["few"]) >= 64
        few = F.when(full, none).otherwise(acc["few"])
        own = F.when(holds(x["match"]), F.array(F.struct(begin.alias("start"), stop.alias("end")))).otherwise(none)
        return F.struct(stop.alias("at"), F.concat(few, own).alias("few"), F.when(full, F.concat(acc["many"], F.array(acc["few"]))).otherwise(acc["many"]).alias("many"))

    found = F.aggregate(both, start, step, lambda acc: F.flatten(F.concat(acc["many"], F.array(acc["few"]))))
    return F.when(text.rlike(pattern), found).otherwise(none)


class SecretScan:
    """Secrets of every text; null texts are empty, other columns are left as they are.

    ``threshold`` bounds the mean log ratio, ``least`` the length of a judged run.
    """

    def __init__(self, spark: SparkSession, samples: DataFrame | None = None, threshold: float = 0.6, least: int = 20):
        self.table = train(samples if samples is not None else labelled_samples(spark))
        self.threshold, self.least = threshold, least

    def random(self, value: Column) -> Column:
        """The models call this string random; it holds a digit and a letter."""
        side, logs = len(ALPHABET) + 1, F.split(F.lit(",".join(map(str, self.table))), ",").cast("array<double>")
        code = lambda c: F.call_function("instr", F.lit(ALPHABET), c)

        def step(acc, c):
            pair = F.element_at(logs, acc["last"] * side + code(c) + 1)
            return F.struct(code(c).alias("last"), (acc["sum"] + F.when(acc["last"] < 0, F.lit(0.0)).otherwise(pair)).alias("sum"))

        start = F.struct(F.lit(-1).alias("last"), F.lit(0.0).alias("sum"))
        mean = F.aggregate(F.split(value, ""), start, step, lambda acc: acc["sum"]) / (F.length(value) - 1)
        return value.rlike("[0-9]") & value.rlike("[A-Za-z]") & (mean > self.threshold)

    def spans(self, text: Column) -> tuple[Column, Column]:
        """Spans of the fixed patterns and of random runs: array<struct<start, rank, end>>; rank is the place in KINDS."""
        ranked = lambda found, k: F.transform(found, lambda x: F.struct(x["start"].alias("start"), F.lit(k).alias("rank"), x["end"].alias("end")))
        anything = lambda _: F.lit(True)
        assign = _spans(text, ASSIGN, lambda m: F.length(F.regexp_extract(m, ASSIGN, 2)) >= 6)
        base = F.concat(ranked(assign, 0), ranked(_spans(text, ACCESS, anything), 1), ranked(_spans(text, HEX, anything), 2))
        runs = ranked(_spans(text, RUN % self.least, self.random), 3)
        return base, runs

    def found(self, docs: DataFrame) -> DataFrame:
        """``docs`` with ``kdiff_secret_spans_``; a random run inside a base span is not listed again."""
        text = F.coalesce(F.col("text"), F.lit(""))
        base, runs = self.spans(text)
        held = docs.withColumns({"kdiff_secret_base_": base, "kdiff_secret_runs_": runs})
        inside = lambda r: F.exists("kdiff_secret_base_", lambda b: (b["start"] <= r["start"]) & (r["end"] <= b["end"]))
        new = F.filter("kdiff_secret_runs_", lambda r: ~inside(r))
        return held.withColumn("kdiff_secret_spans_", F.array_sort(F.concat("kdiff_secret_base_", new))).drop("kdiff_secret_base_", "kdiff_secret_runs_")

    def report(self, docs: DataFrame) -> DataFrame:
        """(doc_id, n_assign, n_access, n_hex, base_sha256, spans, n_random) for each row."""
        kind = lambda x: F.element_at(F.array(*map(F.lit, KINDS)), x["rank"] + 1)
        named = lambda found: F.array_join(F.transform(found, lambda x: F.concat_ws(":", kind(x), x["start"].cast("string"), x["end"].cast("string"))), ",")
        many = lambda k: F.size(F.filter("kdiff_secret_spans_", lambda x: x["rank"] == k)).cast("long")
        held = self.found(docs.select("doc_id", "text")).select("doc_id", "kdiff_secret_spans_")
        base = F.filter("kdiff_secret_spans_", lambda x: x["rank"] < 3)
        return held.select("doc_id", many(0).alias("n_assign"), many(1).alias("n_access"), many(2).alias("n_hex"), F.sha2(named(base).cast("binary"), 256).alias("base_sha256"), named(F.col("kdiff_secret_spans_")).alias("spans"), many(3).alias("n_random"))

    def redacted(self, docs: DataFrame, mark: str = "[secret]") -> DataFrame:
        """``docs`` with each stretch of secrets in ``text`` replaced by ``mark``, and n_chars, if any, counted anew."""
        held = self.found(docs)
        start = F.struct(F.lit(0).alias("at"), F.lit("").alias("out"))
        text = F.col("text")

        def step(acc, x):
            before = F.when(x["start"] > acc["at"], F.substring(text, acc["at"] + 1, x["start"] - acc["at"])).otherwise(F.lit(""))
            new = (x["start"] >= acc["at"]) & ((x["start"] > acc["at"]) | (acc["at"] == 0))
            return F.struct(F.greatest(acc["at"], x["end"]).alias("at"), F.concat(acc["out"], before, F.when(new, F.lit(mark)).otherwise(F.lit(""))).alias("out"))

        rebuilt = F.aggregate("kdiff_secret_spans_", start, step, lambda acc: F.concat(acc["out"], F.substring(text, acc["at"] + 1, F.length(text))))
        clean = held.withColumn("text", F.when(F.size("kdiff_secret_spans_") > 0, rebuilt).otherwise(text)).drop("kdiff_secret_spans_")
        return clean.withColumn("n_chars", F.length("text").cast("long")) if "n_chars" in docs.columns else clean
