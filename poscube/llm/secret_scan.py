"""Secret scan: patterns, and a log-likelihood ratio of two character Markov models.

Base spans come from three patterns. All other tokens of LEAST_TOKEN characters or more
are scored by two first-order character models: one of random strings, counted on the values of all base spans, one
of ordinary tokens (words, identifiers, paths, numbers), counted on the texts of at most `sample_docs` documents without their base spans. A token
whose ratio is at least `MIN_RATIO` in total and `MIN_MEAN` a character becomes a span of kind markov.

Everything runs in DataFrame functions. Positions count code points, ends are exclusive; they are running sums over the pieces of a text, which arrays give by doubling, so
that a text of n matches takes n log n steps. The two models go into the plan as one
array of len(ALPHABET)^2 ratios, whatever the size of the data.

Defined cases: null text counts as empty and has no spans; repeated rows are scanned alike; with no base span in the
whole table there is nothing to learn random strings from and no span is added; an empty table gives no rows; other columns are dropped.
"""

from __future__ import annotations

import math
from collections.abc import Callable

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from .common import staged, text_or_empty

# The three base patterns and their least lengths.
ASSIGN = r"""((?i:password|passwd|secret|token|api_?key))["']?\x20*[:=]\x20*["']?([A-Za-z0-9+/_.=-]+)"""
ACCESS = r"AKIA[A-Z0-9]+"
HEX = r"[0-9a-f]+"
LEAST = {"assign": 6, "access": 20, "hex": 24}

LEAST_TOKEN = 16
TOKEN = rf"[A-Za-z0-9+/_=-]{{{LEAST_TOKEN},}}"
ALPHABET = "abcdefghijklmnopqrstuvwxyzABCDEFGHIJKLMNOPQRSTUVWXYZ0123456789+/_=-"
MIN_RATIO, MIN_MEAN, SAMPLE_DOCS = 8.0, 0.4, 4000


def _let(value: Column, use: Callable[[Column], Column]) -> Column:
    """use(value), with value evaluated once."""
    return F.get(F.transform(F.array(value), use), F.lit(0))


def _running(values: Column, merge: Callable[[Column, Column], Column], neutral: int) -> Column:
    """Running results of an array of numbers from its start, by doubling: in round k every element takes in the one 2^k places before it."""
    rounds = F.when(F.size(values) > 1, F.sequence(F.lit(0), F.ceil(F.log2(F.size(values))).cast("int") - 1)).otherwise(F.array().cast("array<int>"))

    def doubled(held: Column, k: Column) -> Column:
        back = F.pow(F.lit(2), k).cast("int")
        moved = F.concat(F.array_repeat(F.lit(neutral), F.least(back, F.size(held))), F.slice(held, F.lit(1), F.greatest(F.lit(0), F.size(held) - back)))
        return F.zip_with(held, moved, merge)

    return F.aggregate(rounds, values, doubled)


def _matches(text: Column, pattern: str, group: int | None = None) -> Column:
    """array<struct<start, end, text>> of all matches, leftmost and non-overlapping; text is that of `group`, or the match.

    The pieces between matches give the positions: Spark has no function for those.
    """

    def placed(both: Column) -> Column:
        sizes = F.transform(both["found"], F.length)
        steps = F.zip_with(F.slice(both["gaps"], F.lit(1), F.size(both["found"])), sizes, lambda x, y: x + y)
        joined = F.arrays_zip(both["found"].alias("found"), _running(steps, lambda x, y: x + y, 0).alias("stop"))
        own = lambda m: F.regexp_extract(m, pattern, group) if group else m
        return F.transform(joined, lambda m: F.struct((m["stop"] - F.length(m["found"])).alias("start"), m["stop"].alias("end"), own(m["found"]).alias("text")))

    found = F.regexp_extract_all(text, F.lit(pattern), F.lit(0)).alias("found")
    return _let(F.struct(found, F.transform(F.split(text, pattern, -1), F.length).alias("gaps")), placed)


_NONE = "array<struct<start:int,end:int,text:string>>"


def _when(likely: Column, matches: Column) -> Column:
    return F.when(likely, matches).otherwise(F.array().cast(_NONE))


def base_matches(text: Column) -> dict[str, Column]:
    """The kinds in order, each an array of its matches that are long enough."""
    assign = _when(text.rlike(ASSIGN), _matches(text, ASSIGN, 2))
    access = _when(text.contains("AKIA"), _matches(text, rf"AKIA[A-Z0-9]{{{LEAST['access'] - 4},}}"))
    hexes = _when(text.rlike(rf"[0-9a-f]{{{LEAST['hex']}}}"), _matches(text, rf"[0-9a-f]{{{LEAST['hex']},}}"))
    return {"assign": F.filter(assign, lambda m: F.length(m["text"]) >= LEAST["assign"]), "access": access, "hex": hexes}


def _apart(tokens: Column, spans: Column) -> Column:
    """The tokens that overlap no span, both arrays of structs with start and end.

    All are sorted together: a token is free if no span that begins before it ends behind its start, and none that begins behind it begins before its end.
    """

    def chosen(rows: Column) -> Column:
        far = (1 << 31) - 1
        reach = _running(F.transform(rows, lambda m: F.when(m["span"] == 0, m["end"]).otherwise(0)), lambda x, y: F.greatest(x, y), 0)
        next_ = F.reverse(_running(F.transform(F.reverse(rows), lambda m: F.when(m["span"] == 0, m["start"]).otherwise(far)), lambda x, y: F.least(x, y), far))
        joined = F.arrays_zip(rows.alias("own"), reach.alias("reach"), next_.alias("next"))
        free = F.filter(joined, lambda m: (m["own"]["span"] == 1) & (m["reach"] <= m["own"]["start"]) & (m["next"] >= m["own"]["end"]))
        return F.transform(free, lambda m: F.struct(m["own"]["start"].alias("start"), m["own"]["end"].alias("end"), m["own"]["text"].alias("text")))

    row = lambda m, span, text: F.struct(m["start"].alias("start"), F.lit(span).alias("span"), m["end"].alias("end"), text.alias("text"))
    rows = F.concat(F.transform(spans, lambda m: row(m, 0, F.lit(""))), F.transform(tokens, lambda m: row(m, 1, m["text"])))
    return F.when(F.size(spans) == 0, tokens).otherwise(_let(F.array_sort(rows), chosen))


def _pairs(tokens: DataFrame, name: str, times: Column | None = None) -> DataFrame:
    """Counts of adjacent characters of the column `token`, by a, b; each token counts `times` times."""
    at = tokens.filter(F.length("token") > 1).select("token", (F.lit(1) if times is None else times).alias("times"), F.explode(F.sequence(F.lit(1), F.length("token") - 1)).alias("i"))
    return at.select(F.substring("token", F.col("i"), F.lit(1)).alias("a"), F.substring("token", F.col("i") + 1, F.lit(1)).alias("b"), "times").groupBy("a", "b").agg(F.sum("times").alias(name))


def train(found: DataFrame, docs: DataFrame, sample_docs: int = SAMPLE_DOCS) -> list[float] | None:
    """Log ratios of all pairs of ALPHABET, row by row; None if there is no random string to learn from.

    `found` has an array `values` of secrets for each document. The ordinary tokens, of 4 characters or more, come from the sample_docs documents with the
    least hash of doc_id, where base spans are cut out of the texts; a token that could be a candidate and holds a digit counts only if two documents have it.
    """
    random = _pairs(found.select(F.explode("values").alias("token")), "random")
    ids = docs.select("doc_id").distinct().orderBy(F.xxhash64("doc_id"), "doc_id").limit(sample_docs)
    text = text_or_empty()
    for pattern in (ASSIGN, ACCESS, rf"[0-9a-f]{{{LEAST['hex']},}}"):
        text = F.regexp_replace(text, pattern, " ")
    words = docs.join(F.broadcast(ids), "doc_id", "left_semi").select("doc_id", F.explode(F.regexp_extract_all(text, F.lit(r"[A-Za-z0-9+/_=-]{4,}"), F.lit(0))).alias("token"))
    seen = words.groupBy("token").agg(F.count(F.lit(1)).alias("times"), F.min("doc_id").alias("low"), F.max("doc_id").alias("high"))
    ordinary = seen.filter((F.length("token") < LEAST_TOKEN) | ~F.col("token").rlike("[0-9]") | (F.col("low") < F.col("high")))
    plain = _pairs(ordinary, "plain", F.col("times"))
    counts = {(r["a"], r["b"]): (r["random"] or 0, r["plain"] or 0) for r in random.join(plain, ["a", "b"], "full").collect() if r["a"] in ALPHABET and r["b"] in ALPHABET}
    if not any(x for x, _ in counts.values()):
        return None
    ratios, n = [], len(ALPHABET)
    for a in ALPHABET:
        rows = [counts.get((a, b), (0, 0)) for b in ALPHABET]
        sums = [sum(r[k] for r in rows) + n for k in (0, 1)]
        ratios += [math.log((x + 1) / sums[0]) - math.log((y + 1) / sums[1]) for x, y in rows]
    return ratios


def log_ratio(token: Column, ratios: list[float]) -> Column:
    """Sum of the log ratios of a token's adjacent characters, all of ALPHABET."""
    table, n = F.array(*[F.lit(round(r, 6)) for r in ratios]), len(ALPHABET)
    code = lambda i: F.instr(F.lit(ALPHABET), F.substring(token, i, F.lit(1)))
    return F.aggregate(F.sequence(F.lit(1), F.length(token) - 1), F.lit(0.0), lambda s, i: s + F.get(table, (code(i) - 1) * n + code(i + 1) - 1))


def scan(docs: DataFrame, sample_docs: int = SAMPLE_DOCS) -> DataFrame:
    """doc_id and spans: array<struct<start, end, rank, kind, text>> by start, then kind (assign, access, hex, markov)."""
    text = F.col("text")
    kinds = base_matches(text)
    known = {k: F.transform(m, lambda x: F.struct(x["start"].alias("start"), x["end"].alias("end"))) for k, m in kinds.items()}
    values = F.flatten(F.array(*[F.transform(m, lambda x: x["text"]) for m in kinds.values()]))
    others = _when(text.rlike(TOKEN), _matches(text, TOKEN))
    found = staged(docs.select("doc_id", text_or_empty().alias("text")).select("doc_id", *[v.alias(k) for k, v in known.items()], values.alias("values"), others.alias("others")))
    ratios = train(found.filter(F.size("values") > 0), docs, sample_docs)

    def ranked(kind: str, rank: int) -> Column:
        return F.transform(F.col(kind), lambda m: F.struct(m["start"].alias("start"), m["end"].alias("end"), F.lit(rank).alias("rank"), F.lit(kind).alias("kind")))

    base = F.concat(*[ranked(k, i) for i, k in enumerate(("assign", "access", "hex"))])
    if ratios is None:
        extra = F.array().cast("array<struct<start:int,end:int,rank:int,kind:string>>")
    else:
        scored = F.filter(F.col("others"), lambda m: log_ratio(m["text"], ratios) >= F.greatest(F.lit(MIN_RATIO), F.lit(MIN_MEAN) * F.length(m["text"])))
        free = _apart(F.when(F.size("others") > 0, scored).otherwise(F.array().cast(_NONE)), base)
        extra = F.transform(free, lambda m: F.struct(m["start"].alias("start"), m["end"].alias("end"), F.lit(3).alias("rank"), F.lit("markov").alias("kind")))
    return found.select("doc_id", F.array_sort(base).alias("base"), F.array_sort(F.concat(base, extra)).alias("spans"))


def as_text(spans: Column) -> Column:
    """kind:start:end, joined by commas."""
    return F.array_join(F.transform(spans, lambda m: F.concat_ws(":", m["kind"], m["start"].cast("string"), m["end"].cast("string"))), ",")


def digest(spans: DataFrame) -> DataFrame:
    """doc_id, n_assign, n_access, n_hex, base_sha256, spans: the digest of what `scan` returns."""
    count = lambda kind: F.size(F.filter("base", lambda m: m["kind"] == kind)).cast("long").alias(f"n_{kind}")
    return spans.select("doc_id", count("assign"), count("access"), count("hex"), F.sha2(as_text(F.col("base")).cast("binary"), 256).alias("base_sha256"), as_text(F.col("spans")).alias("spans"))
