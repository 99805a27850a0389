"""Secret scanning: three fixed patterns, and character Markov models that find random strings the patterns miss.

Base spans are pattern matches (assignments of a value to a telling name, access keys, runs of hexadecimal digits) of a
least length. Candidates are all other runs of identifier characters from the least length of an assigned value on; of a
run that base spans cover in part, each piece they leave is a candidate, however short. Two first-order Markov models,
one of random strings and one of ordinary identifiers, give the log-likelihood ratio of a candidate. Nothing else
decides: it is a span of kind `random` if its mean ratio per transition reaches THRESHOLD and its summed ratio reaches
EVIDENCE, which only matters for short ones.

Training samples are labelled by where they come from: values of base spans and digests in three alphabets are random;
words of the documents, compounds and counted forms of them, and other runs too short to be candidates are ordinary, as
are counted numbers, dates and rules of one repeated sign, so digits alone do not make a string random. Which values and
documents are drawn is told by their hashes, with a threshold that lets about most_values and most_docs through: nothing
is sorted or sent to one task. The transition counts are a fixed-size table, so the models travel as a literal.
`held_out` measures the models on labelled strings that they have not seen.

Nulls: a null text is empty and has no spans; null doc_ids pass through. Repeated rows are scanned alike. Whole texts are
scanned, however long. Empty tables give empty results and leave the digest samples to train from. Only doc_id and text
are read. Only DataFrame functions: no Python runs on executors.
"""

from __future__ import annotations

import math

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from .common import materialize, text_of

ASSIGN = r"""((?i:password|passwd|secret|token|api_?key))["']?\x20*[:=]\x20*["']?([A-Za-z0-9+/_.=-]+)"""
#: (kind, pattern, a pattern that any text with a match has, group with the value, least length of the value).
#: Runs of a least length are the long ones among all maximal runs.
BASE = (
    ("assign", ASSIGN, r"(?i:password|passwd|secret|token|api_?key)", 2, 12),
    ("access", r"AKIA[A-Z0-9]{14,}", r"AKIA", 0, 18),
    ("hex", r"[0-9a-f]{16,}", r"[0-9a-f]{16}", 0, 16),
)
IDENTIFIER = "[A-Za-z0-9+/_=-]"
LEAST = 12
CANDIDATE = f"{IDENTIFIER}{{{LEAST},}}"
#: Least mean ratio of a transition, and least sum over a string: what 20 characters of the least mean ratio have.
THRESHOLD, EVIDENCE = 1.0, 19.0
_CODES = 128


def found(text: Column, pattern: str, quick: str, group: int, least: int) -> Column:
    """Array of (start, end, value) for the leftmost matches that do not overlap, without those whose value is too short."""
    gaps = F.transform(F.split(text, pattern, -1), lambda s: F.length(s))
    whole = F.regexp_extract_all(text, F.lit(pattern), F.lit(0))
    value = F.regexp_extract_all(text, F.lit(pattern), F.lit(group))
    rows = F.arrays_zip(gaps.alias("gap"), whole.alias("whole"), value.alias("value"))
    nothing = F.array().cast("array<struct<start:int,end:int,value:string>>")

    def add(acc: Column, r: Column) -> Column:
        start = acc["at"] + r["gap"]
        end = start + F.length(r["whole"])
        long = F.length(r["value"]) >= least
        got = F.when(long, F.array(F.struct(start.alias("start"), end.alias("end"), r["value"].alias("value")))).otherwise(nothing)
        return F.when(r["whole"].isNull(), acc).otherwise(F.struct(end.alias("at"), F.concat(acc["spans"], got).alias("spans")))

    spans = F.aggregate(rows, F.struct(F.lit(0).alias("at"), nothing.alias("spans")), add, lambda acc: acc["spans"])
    return F.when(text.rlike(quick), spans).otherwise(nothing)


def scan(docs: DataFrame) -> DataFrame:
    """doc_id, an array of spans for each base kind, and `candidate`, the long runs without what base spans cover of them."""
    text = text_of()
    x = docs.select("doc_id", *[found(text, *rest).alias(kind) for kind, *rest in BASE], found(text, CANDIDATE, CANDIDATE, 0, LEAST).alias("candidate"))
    base = F.concat(*[kind for kind, *_ in BASE])
    return x.withColumn("candidate", F.flatten(F.transform("candidate", lambda c: _left(c, base))))


def _left(run: Column, base: Column) -> Column:
    """The pieces of a run, (start, end, value), that no span of base covers."""
    nothing = F.array().cast("array<struct<start:int,end:int,value:string>>")

    def piece(start: Column, end: Column) -> Column:
        value = F.substring(run["value"], start - run["start"] + 1, end - start)
        return F.when(end > start, F.array(F.struct(start.alias("start"), end.alias("end"), value.alias("value")))).otherwise(nothing)

    def cut(acc: Column, b: Column) -> Column:
        return F.struct(F.greatest(acc["at"], b["end"]).alias("at"), F.concat(acc["out"], piece(acc["at"], b["start"])).alias("out"))

    over = F.array_sort(F.filter(base, lambda b: (b["start"] < run["end"]) & (run["start"] < b["end"])))
    pieces = F.aggregate(over, F.struct(run["start"].alias("at"), nothing.alias("out")), cut, lambda acc: F.concat(acc["out"], piece(acc["at"], run["end"])))
    return F.when(F.size(over) == 0, F.array(run)).otherwise(pieces)


def _drawn(of: list[Column], most: int, among: int) -> Column:
    """Whether a row's hash is among the share of hashes that lets about `most` of `among` rows through."""
    return F.pmod(F.xxhash64(F.lit(17), *of), F.lit(1 << 30)) < (1 << 30) * min(1.0, most / max(1, among))


def samples(scanned: DataFrame, docs: DataFrame, most_values: int = 20_000, most_docs: int = 2_000, digests: int = 3_000) -> DataFrame:
    """(value, secret): labelled strings."""
    spark = docs.sparkSession
    n_docs, n_values = scanned.agg(F.count("*"), F.coalesce(F.sum(sum(F.size(kind) for kind, *_ in BASE)), F.lit(0))).first()
    values = scanned.select(F.explode(F.concat(*[kind for kind, *_ in BASE])).alias("s")).select(F.col("s.value").alias("value"))
    values = values.filter(_drawn([F.col("value")], most_values, n_values)).distinct()
    n = spark.range(digests)
    raw = F.sha2(F.concat(F.lit("sample "), F.col("id").cast("string")), 256)
    kinds = (F.substring(raw, 1, 40), F.translate(F.base64(F.unhex(raw)), "=", ""), F.upper(F.conv(F.substring(raw, 1, 15), 16, 36)))
    made = n.select(F.explode(F.array(*kinds)).alias("value"))
    some = docs.select("doc_id", text_of().alias("text")).filter(_drawn([F.col("doc_id"), F.col("text")], most_docs, n_docs))
    # nothing that could be a candidate itself is taken for ordinary
    alone = lambda of: F.regexp_extract_all("text", F.lit(f"(?<!{IDENTIFIER}){of}(?!{IDENTIFIER})"), F.lit(0))
    words, short = alone(f"[A-Za-z]{{3,{LEAST - 1}}}"), alone(f"{IDENTIFIER}{{2,{LEAST - 1}}}")

    def forms(x: Column, i: Column) -> Column:
        after, number = F.coalesce(F.get("w", i + 1), F.lit("")), (i % 100).cast("string")
        return F.array(x, *[F.concat(x, F.lit(by), after) for by in "_-/"], F.concat(x, F.initcap(after), F.lit("s")), F.concat(x, number), F.concat(x, F.lit("_"), after, F.lit("_"), number))

    plain = some.select(words.alias("w"), short.alias("short")).select(F.explode(F.concat(F.flatten(F.transform("w", forms)), "short")).alias("value"))
    day = F.date_add(F.lit("1995-01-01").cast("date"), (F.col("id") * 5 % 14_600).cast("int")).cast("string")
    counted = [F.pmod(F.xxhash64("id"), F.lit(10**13)).cast("string"), F.concat(day, F.lit("T"), F.lpad((F.col("id") % 24).cast("string"), 2, "0")), *[F.repeat(F.lit(sign), 5) for sign in "-_=+/"]]
    plain = plain.unionByName(n.select(F.explode(F.array(*counted)).alias("value")))
    return values.unionByName(made).select("value", F.lit(True).alias("secret")).unionByName(plain.select("value", F.lit(False).alias("secret")))


def _codes(value: Column) -> Column:
    return F.transform(F.filter(F.split(value, ""), lambda c: c != ""), lambda c: F.least(F.ascii(c), F.lit(_CODES - 1)))


def ratios(labelled: DataFrame) -> list[float]:
    """Log-likelihood ratio of each transition, random over ordinary: a table of 128 x 128."""
    x = labelled.select("secret", _codes(F.col("value")).alias("c"))
    steps = x.select("secret", F.explode(F.transform(F.slice("c", 1, F.greatest(F.size("c") - 1, F.lit(0))), lambda a, i: a * _CODES + F.get("c", i + 1))).alias("step"))
    rows = steps.groupBy("secret", "step").count().collect()  # 2 x 128 x 128 rows at most
    count = {s: [0.0] * _CODES**2 for s in (True, False)}
    for r in rows:
        count[r["secret"]][r["step"]] = r["count"]
    used = sorted({a for s in count.values() for k, v in enumerate(s) if v for a in divmod(k, _CODES)}) or [0]
    out = [0.0] * _CODES**2
    for a in used:
        row = {s: sum(count[s][a * _CODES + b] + 0.5 for b in used) for s in count}
        for b in used:
            p, q = ((count[s][a * _CODES + b] + 0.5) / row[s] for s in (True, False))
            out[a * _CODES + b] = math.log(p / q)
    return out


def summed_ratio(value: Column, table: list[float]) -> Column:
    literal = F.split(F.lit(",".join(f"{x:.6g}" for x in table)), ",").cast("array<double>")  # folded into a literal
    codes = _codes(value)
    return F.aggregate(codes, F.struct(F.lit(-1).alias("last"), F.lit(0.0).alias("sum")), lambda acc, c: F.struct(c.alias("last"), (acc["sum"] + F.when(acc["last"] >= 0, F.get(literal, acc["last"] * _CODES + c)).otherwise(0.0)).alias("sum")), lambda acc: acc["sum"])


def mean_ratio(value: Column, table: list[float]) -> Column:
    return summed_ratio(value, table) / F.greatest(F.length(value) - 1, F.lit(1))


def held_out(labelled: DataFrame, threshold: float = THRESHOLD, evidence: float = EVIDENCE) -> dict[str, float]:
    """Precision and recall, over different strings of a candidate's length, of models that have seen the other half of the
    strings; and the least evidence at which at most one ordinary string of a thousand passes."""
    x = materialize(labelled.distinct().withColumn("seen", F.pmod(F.xxhash64(F.lit(5), "value"), F.lit(2)) == 0))
    table = ratios(x.filter("seen"))
    new = x.filter(~F.col("seen") & (F.length("value") >= LEAST)).select("secret", summed_ratio(F.col("value"), table).alias("sum"), (threshold * (F.length("value") - 1)).alias("mean"))
    hit = F.col("sum") >= F.greatest(F.col("mean"), F.lit(evidence))
    count = lambda of: F.count(F.when(of, 1))
    r = new.agg(count(hit & F.col("secret")).alias("caught"), count(F.col("secret")).alias("secrets"), count(hit).alias("hits"), F.percentile_approx(F.when(~F.col("secret"), F.col("sum")), 0.999, 10_000).alias("least")).first()
    return {"precision": r.caught / max(1, r.hits), "recall": r.caught / max(1, r.secrets), "least_evidence": r.least}


def find_secrets(docs: DataFrame, threshold: float = THRESHOLD, **how) -> DataFrame:
    """One row for each row of docs: doc_id and `spans`, an array of (start, rank, end, kind, value), by start and kind. Places count code points; ends are exclusive."""
    scanned = materialize(scan(docs))
    table = ratios(samples(scanned, docs, **how))
    least = lambda c: F.greatest(threshold * (F.length(c["value"]) - 1), F.lit(EVIDENCE))
    random = F.filter("candidate", lambda c: summed_ratio(c["value"], table) >= least(c))

    def named(rank: int, kind: str, spans: Column) -> Column:
        return F.transform(spans, lambda s: F.struct(s["start"].alias("start"), F.lit(rank).alias("rank"), s["end"].alias("end"), F.lit(kind).alias("kind"), s["value"].alias("value")))

    kinds = [*((kind, F.col(kind)) for kind, *_ in BASE), ("random", random)]
    return scanned.select("doc_id", F.array_sort(F.concat(*[named(rank, *k) for rank, k in enumerate(kinds)])).alias("spans"))


def report(found_spans: DataFrame) -> DataFrame:
    """Counts and digests of find_secrets' result."""
    say = lambda spans: F.array_join(F.transform(spans, lambda s: F.concat_ws(":", s["kind"], s["start"].cast("string"), s["end"].cast("string"))), ",")
    of = lambda kind: F.size(F.filter("spans", lambda s: s["kind"] == kind)).cast("long")
    base = F.filter("spans", lambda s: s["kind"] != "random")
    return found_spans.select("doc_id", *[of(kind).alias(f"n_{kind}") for kind in ("assign", "access", "hex")], F.sha2(say(base), 256).alias("base_sha256"), say(F.col("spans")).alias("spans"))
