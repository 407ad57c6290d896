"""Secret scans with DataFrame functions only.

Base rules are three regular expressions. Beside them, runs of the characters that keys are
made of are scored by two character Markov models, one of random strings and one of ordinary
identifiers: the mean log-likelihood ratio over a run's transitions decides. Both models are
counted from labelled samples by DataFrame aggregation; what reaches the driver is one count
for each pair of characters of a fixed alphabet.

Positions come from the text between matches (`split` by the same expression): lengths of
gaps and matches add up, in code points.

Defined cases: a null text is empty and has no spans; repeated rows and null ids give a row
each; an empty table gives no rows; other columns, whatever their names, are kept by `redact`
and ignored by `scan`; a text with many keys or one very long run takes n log n time.
"""

from __future__ import annotations

import math

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from .common import text_or_empty

#: Base rules, fixed values: kind, expression, length that counts, which group has it.
RULES = (
    ("assign", r"""(?i:(password|passwd|secret|token|api_?key))["']?\x20*[:=]\x20*["']?([A-Za-z0-9+/_.=-]+)""", 6, 2),
    ("access", r"AKIA[A-Z0-9]+", 20, 0),
    ("hex", r"(?<![0-9a-f])[0-9a-f]{24,}", 24, 0),
)
MODEL_KIND = "markov"
ALPHABET = "abcdefghijklmnopqrstuvwxyzABCDEFGHIJKLMNOPQRSTUVWXYZ0123456789+/_-"
CANDIDATE = r"(?<![A-Za-z0-9+/_-])[A-Za-z0-9+/_-]{20,}"
_SPAN = "array<struct<start:int,rule:int,end:int>>"
_N = len(ALPHABET) + 1  # 0 stands for any other character
_BLOCK = 256  # characters of a block that text is cut from
_PIECE = 4096  # transitions that are scored at once
_STEPS = [1 << k for k in range(31)]


def _let(value: Column, body) -> Column:
    """`body(value)` with the value computed once for a row, however often it is used inside lambdas."""
    return F.get(F.transform(F.array(value), body), F.lit(0))


def _running(values: Column, fold, ahead: bool = False) -> Column:
    """For each place the fold of all values up to it (`ahead`: from it on), by doubling steps."""
    def double(a, step):
        return F.when(step < F.size(a), F.transform(a, lambda x, i: fold(x, F.coalesce(F.get(a, i + step if ahead else i - step), x if fold is not _plus else F.lit(0))))).otherwise(a)

    return F.aggregate(F.array(*map(F.lit, _STEPS)), values, double)


def _plus(x: Column, y: Column) -> Column:
    return x + y


def _no_spans() -> Column:
    return F.array().cast(_SPAN)


def _located(text: str, pattern: str, found: str, rule: int, keep: Column) -> Column:
    """Spans of the matches in array column `found` whose flag in `keep` is set.

    Ends are running sums of the lengths of gaps and matches, so the work is n log n for n matches.
    """
    both = F.zip_with(F.slice(F.split(F.col(text), pattern, -1), F.lit(1), F.size(found)), F.col(found), lambda gap, match: F.length(gap) + F.length(match))
    kept = _let(_running(both, _plus), lambda ends: F.zip_with(ends, F.zip_with(F.col(found), keep, lambda match, ok: F.struct(F.length(match).alias("n"), ok.alias("ok"))), lambda end, m: F.struct((end - m["n"]).alias("start"), F.lit(rule).alias("rule"), end.alias("end"), m["ok"].alias("ok"))))
    spans = F.transform(F.filter(kept, lambda x: x["ok"]), lambda x: F.struct(x["start"].alias("start"), x["rule"].alias("rule"), x["end"].alias("end")))
    return F.when(F.size(found) > 0, spans).otherwise(_no_spans())


def train(samples: DataFrame, string: str = "string", label: str = "random") -> list[float]:
    """Log-likelihood ratio of each pair of characters, from labelled strings.

    The list has a value for (first, second) at first * _N + second; counts are smoothed by one
    for each pair.
    """
    pairs = samples.where(F.length(string) > 1).select(F.col(label).alias("random"), F.explode(F.expr(f"transform(sequence(1, length({string}) - 1), i -> locate(substring({string}, i, 1), '{ALPHABET}') * {_N} + locate(substring({string}, i + 1, 1), '{ALPHABET}'))")).alias("pair"))
    counted = {(r["random"], r["pair"]): r["n"] for r in pairs.groupBy("random", "pair").agg(F.count("*").alias("n")).collect()}
    out = []
    for first in range(_N):
        logs = []
        for kind in (True, False):
            own = [counted.get((kind, first * _N + second), 0) + 1 for second in range(_N)]
            total = math.log(sum(own))
            logs.append([math.log(x) - total for x in own])
        out += [a - b for a, b in zip(*logs)]
    return out


#: Words of ordinary identifiers, fixed values.
WORDS = "get set value name user index count list item data node key map error message config default handler request response session table column query result buffer string number service client server account project version update delete create process manager controller factory builder context document resource connection transaction".split()


def default_samples(docs: DataFrame, text_column: str = "text", id_column: str = "doc_id", max_docs: int = 400, n: int = 4000) -> DataFrame:
    """Labelled strings: made random strings, made identifiers, and the words of a bounded sample of documents.

    The sample takes the `max_docs` rows with the smallest hash of the id; two models with a
    fixed alphabet need no more.
    """
    ids = docs.sparkSession.range(n)
    digest = F.unhex(F.sha2(F.concat(F.lit("sample"), F.col("id").cast("string")), 256))
    base64 = F.regexp_replace(F.base64(digest), "=", "")
    shapes = [base64, F.regexp_replace(base64, "[+/]", ""), F.hex(digest), F.lower(F.hex(digest)), F.upper(F.regexp_replace(base64, "[+/]", "")), F.translate(base64, "+/", "-_")]
    random = ids.select(F.explode(F.array(*shapes)).alias("string")).withColumn("random", F.lit(True))
    words = F.array(*map(F.lit, WORDS))
    pick = lambda k: F.get(words, F.pmod(F.xxhash64("id", F.lit(k)), F.lit(len(WORDS))).cast("int"))
    a, b, c, d = (pick(k) for k in range(4))
    made = ids.select(F.explode(F.array(F.concat_ws("_", a, b, c, d), F.concat(a, F.initcap(b), F.initcap(c), F.initcap(d)), F.upper(F.concat_ws("_", a, b, c, d)), F.concat_ws("-", a, b, c, d), F.concat_ws("/", a, b, c, d), F.concat(a, b, c, d), F.concat_ws("_", a, b, F.pmod("id", F.lit(100)).cast("string")))).alias("string"))
    lines = ids.where("id < 200").select(F.explode(F.array(*(F.lit(c * 24) for c in "-_+/xX0"))).alias("string"))
    least = docs.select(F.col(id_column).cast("long").alias("_id")).distinct().orderBy(F.xxhash64("_id"), "_id").limit(max_docs)
    chosen = docs.select(F.col(id_column).cast("long").alias("_id"), text_or_empty(text_column).alias("_text")).join(F.broadcast(least), "_id", "left_semi")
    # What the base rules find is a secret; the other words of the sample are ordinary.
    clean = F.col("_text")
    for _, pattern, _, _ in RULES:
        clean = F.regexp_replace(clean, pattern, " ")
    own = chosen.select(F.explode(F.regexp_extract_all(clean, F.lit("[A-Za-z0-9+/_-]{4,40}"), F.lit(0))).alias("string"))
    ordinary = made.unionByName(lines).unionByName(own).unionByName(own.select(F.upper("string").alias("string")))
    return random.unionByName(ordinary.withColumn("random", F.lit(False)))


def fit(docs: DataFrame, **options) -> list[float]:
    return train(default_samples(docs, **options))


def _constant(numbers: list, kind: str) -> Column:
    """A literal array: the optimizer folds the cast of one split string, once for a plan."""
    return F.split(F.lit(" ".join(map(str, numbers))), " ").cast(f"array<{kind}>")


def _mean_ratio(s: Column, codes: Column, ratios: Column) -> Column:
    """Mean log-likelihood ratio over the transitions of a string of at least two ASCII characters.

    The string is cut into pieces that overlap by one character, so that a run of any length is
    scored in linear time and a piece's arrays are all that is held.
    """
    def piece(p):
        numbers = F.transform(F.split(p, ""), lambda c: F.get(codes, F.ascii(c)))
        return _let(numbers, lambda a: F.aggregate(F.zip_with(a, F.slice(a, F.lit(2), F.size(a)), lambda x, y: F.coalesce(F.get(ratios, x * F.lit(_N) + y), F.lit(0.0))), F.lit(0.0), _plus))

    pieces = F.regexp_extract_all(s, F.lit(f"(?s)(?=(.{{1,{_PIECE + 1}}})).{{1,{_PIECE}}}"), F.lit(1))
    return F.aggregate(F.transform(pieces, piece), F.lit(0.0), _plus) / (F.length(s) - 1)


def _apart(spans: Column, others: Column) -> Column:
    """All of `others` and those of `spans` (disjoint ones) that overlap none of them, in order.

    A span is overlapped by what starts before it when the running maximum of ends passes its
    start, and by what starts after it when the next start comes before its end.
    """
    model = len(RULES)

    def chosen(both):
        ends = _running(F.transform(both, lambda x: F.when(x["rule"] < model, x["end"]).otherwise(F.lit(-1))), F.greatest)
        starts = _running(F.transform(both, lambda x: F.when(x["rule"] < model, x["start"]).otherwise(F.lit(2147483647))), F.least, ahead=True)
        limits = F.zip_with(ends, starts, lambda e, s: F.struct(e.alias("behind"), s.alias("ahead")))
        marked = F.zip_with(both, limits, lambda x, y: F.struct(x.alias("span"), ((x["rule"] < model) | (y["behind"] <= x["start"]) & (y["ahead"] >= x["end"])).alias("ok")))
        return F.transform(F.filter(marked, lambda x: x["ok"]), lambda x: x["span"])

    return _let(F.sort_array(F.concat(others, spans)), chosen)


def _with_spans(docs: DataFrame, ratios: list[float], text_column: str, threshold: float) -> DataFrame:
    """(row, text, s_<rule>, base, all): the caller's columns in one struct, so that no name clashes, and sorted arrays of spans.

    Every match is located once and every candidate scored once.
    """
    df = docs.select(F.struct(*(F.col(f"`{c}`") for c in docs.columns)).alias("row"), text_or_empty(text_column).alias("text"))
    found = [F.regexp_extract_all("text", F.lit(pattern), F.lit(0)).alias(f"f_{name}") for name, pattern, _, _ in RULES]
    df = df.select("*", *found, F.regexp_extract_all("text", F.lit(CANDIDATE), F.lit(0)).alias("f_model"))
    located = []
    for k, (name, pattern, least, group) in enumerate(RULES):
        own = F.regexp_extract_all("text", F.lit(pattern), F.lit(group)) if group else F.col(f"f_{name}")
        located.append(_located("text", pattern, f"f_{name}", k, F.transform(own, _at_least(least))).alias(f"s_{name}"))
    codes = _constant([ALPHABET.find(chr(c)) + 1 for c in range(128)], "int")
    table = _constant([f"{x:.6f}" for x in ratios], "double")
    keep = F.transform(F.col("f_model"), lambda s: _mean_ratio(s, codes, table) > threshold)
    located.append(_located("text", CANDIDATE, "f_model", len(RULES), keep).alias("s_model"))
    df = df.select("row", "text", *located)
    df = df.select("*", F.sort_array(F.concat(*(f"s_{r[0]}" for r in RULES))).alias("base"))
    return df.select("*", F.when(F.size("s_model") > 0, _apart(F.col("s_model"), F.col("base"))).otherwise(F.col("base")).alias("all"))


def _at_least(n: int):
    return lambda x: F.length(x) >= n


def _shown(spans: str) -> Column:
    names = F.array(*(F.lit(r[0]) for r in RULES), F.lit(MODEL_KIND))
    return F.array_join(F.transform(spans, lambda x: F.concat_ws(":", F.get(names, x["rule"]), x["start"].cast("string"), x["end"].cast("string"))), ",")


def scan(docs: DataFrame, ratios: list[float], id_column: str = "doc_id", text_column: str = "text", threshold: float = 0.5) -> DataFrame:
    """Counts of the base rules, the digest of their spans, and all spans as kind:start:end."""
    df = _with_spans(docs.select(F.col(id_column).cast("long").alias("doc_id"), F.col(text_column).alias("text")), ratios, "text", threshold)
    counts = [F.size(f"s_{r[0]}").cast("long").alias(f"n_{r[0]}") for r in RULES]
    return df.select(F.col("row.doc_id").alias("doc_id"), *counts, F.sha2(_shown("base").cast("binary"), 256).alias("base_sha256"), _shown("all").alias("spans"))


def redact(docs: DataFrame, ratios: list[float], text_column: str = "text", marker: str = "[SECRET]", threshold: float = 0.5, length_column: str | None = None) -> DataFrame:
    """All rows and columns of `docs`; in the text a marker stands for each (merged) span.

    `length_column`: a column that follows the text's length where the text changes.
    """
    df = _with_spans(docs, ratios, text_column, threshold)

    def cut(blocks: Column, start: Column, end: Column) -> Column:
        """Characters start to end, from the blocks that hold them."""
        first = F.floor(start / _BLOCK).cast("int")
        whole = F.array_join(F.slice(blocks, first + 1, F.ceil(end / _BLOCK).cast("int") - first), "")
        return F.when(end > start, F.call_function("substring", whole, start - first * _BLOCK + 1, end - start)).otherwise(F.lit(""))

    def masked(parts: Column) -> Column:
        blocks, ends = parts["blocks"], parts["ends"]
        # Spans come by start; one that starts before an earlier end only lengthens its marker.
        marked = F.transform(F.col("all"), lambda x, i: F.struct(x["start"].alias("start"), F.coalesce(F.get(ends, i - 1), F.lit(0)).alias("behind")))
        heads = F.transform(F.filter(marked, lambda x: x["start"] >= x["behind"]), lambda x: F.concat(cut(blocks, x["behind"], x["start"]), F.lit(marker)))
        return F.concat(F.array_join(heads, ""), cut(blocks, F.get(ends, F.size(ends) - 1), F.length("text")))

    parts = F.struct(F.regexp_extract_all("text", F.lit(f"(?s).{{1,{_BLOCK}}}"), F.lit(0)).alias("blocks"), _running(F.transform("all", lambda x: x["end"]), F.greatest).alias("ends"))
    df = df.select("row", F.when(F.size("all") > 0, _let(parts, masked)).alias("new"))
    own = {text_column: F.coalesce(F.col("new"), F.col("row")[text_column])}
    if length_column:
        own[length_column] = F.when(F.col("new").isNotNull(), F.length("new").cast(docs.schema[length_column].dataType)).otherwise(F.col("row")[length_column])
    return df.select(*((own[c] if c in own else F.col("row")[c]).alias(c) for c in docs.columns))
