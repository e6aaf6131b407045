"""Secret scans with a battery of randomness tests, in DataFrame functions only.

Named patterns give the base spans. Beside them every long token without blanks has its
encoding inferred from its characters (hexadecimal, base32, capitals and digits, base64) and
is tested for what random bytes in that encoding would show: uniform use of the alphabet
(chi-squared), runs above and below the middle, and no serial correlation. The three p-values
combine into one. Small values say "not random"; Benjamini-Hochberg control within each class
of lengths decides which tokens that is said of.

What is left may be random or too short to tell. So a second p-value says how likely text that
departs from uniform by at least its encoding's margin would look as uniform as the token
does (noncentral chi-squared). Benjamini-Hochberg control of that one, again within classes of
lengths, bounds the share of such text among the tokens taken for random: the false secrets.
A span of kind `random` is a token of the second call and not of the first.
"""

from __future__ import annotations

import math
from collections.abc import Callable

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from .shared import stored

#: Kinds, their patterns in order, and least lengths.
ASSIGN = r"""((?i:password|passwd|secret|token|api_?key))["']?\x20*[:=]\x20*["']?([A-Za-z0-9+/_.=-]+)"""
ACCESS = r"AKIA[A-Z0-9]{16,}"
HEX = r"[0-9a-f]{24,}"
KINDS = ("assign", "access", "hex", "random")
ASSIGN_LENGTH = 6

TOKEN = r"[A-Za-z0-9+/_-]{20,}"
#: Name, pattern, alphabet, and how far ordinary text departs from uniform (per character).
ENCODINGS = (
    ("hex", "^[0-9a-fA-F]+$", "0123456789abcdef", 0.6),
    ("base32", "^[A-Z2-7]+$", "ABCDEFGHIJKLMNOPQRSTUVWXYZ234567", 1.1),
    ("capital", "^[A-Z0-9]+$", "0123456789ABCDEFGHIJKLMNOPQRSTUVWXYZ", 1.4),
    ("base64", "^[A-Za-z0-9+/_-]+$", "ABCDEFGHIJKLMNOPQRSTUVWXYZabcdefghijklmnopqrstuvwxyz0123456789+/", 3.2),
)
GRID = 20  # steps of the p-value grid a power of ten
DEEPEST = 20 * GRID
BLOCK = 256
LETTERS = 65_536  # characters of a token that are split at once
PART = 4096  # characters of a text that are cut from at once
SPAN = "struct<start:int,kind:int,stop:int>"
CANDIDATE = "struct<start:int,stop:int,class:int,level:int,likeness:int>"


def let(value: Column, body: Callable[[Column], Column]) -> Column:
    """body of a value that is computed once."""
    return F.transform(F.array(value), body)[0]


def tail(z: Column) -> Column:
    """Upper tail of the normal distribution (a polynomial approximation, error below 1e-7)."""

    def half(t: Column, a: Column) -> Column:
        return 0.5 * t * (0.254829592 + t * (-0.284496736 + t * (1.421413741 + t * (-1.453152027 + t * 1.061405429)))) * F.exp(-a * a)

    def body(z: Column) -> Column:
        upper = let(F.abs(z) / math.sqrt(2), lambda a: let(1 / (1 + 0.3275911 * a), lambda t: half(t, a)))
        return let(upper, lambda u: F.when(z >= 0, u).otherwise(1 - u))

    return let(z, body)


def _spans_of(text: Column, matches: Column, pattern: str) -> Column:
    """array<struct<start,stop,n>>: places of all matches in characters, from the lengths of
    what stands between them; sums go by blocks, so that many matches stay cheap."""
    steps = F.zip_with(F.slice(F.split(text, pattern), 1, F.size(matches)), matches, lambda gap, m: F.length(gap) + F.length(m))
    sums = F.transform(F.sequence(F.lit(0), F.floor((F.size(matches) - 1) / BLOCK).cast("int")), lambda b: F.aggregate(F.slice(steps, b * BLOCK + 1, F.lit(BLOCK)), F.lit(0), lambda x, y: x + y))
    both = F.struct(matches.alias("m"), steps.alias("steps"), sums.alias("sums"))
    return F.flatten(F.transform(F.array(both), lambda s: F.transform(s["m"], lambda m, i: F.transform(
        F.array(F.aggregate(F.slice(s["sums"], F.lit(1), F.floor(i / BLOCK).cast("int")), F.lit(0), lambda x, y: x + y) + F.aggregate(F.slice(s["steps"], F.floor(i / BLOCK).cast("int") * BLOCK + 1, i % BLOCK + 1), F.lit(0), lambda x, y: x + y)),
        lambda stop: F.struct((stop - F.length(m)).alias("start"), stop.alias("stop")))[0])))


def _battery(token: Column) -> Column:
    """struct<p, length, text> of one token: the combined p-value of randomness, and the
    p-value of being text in its encoding."""
    out = None
    for _, pattern, alphabet, apart in reversed(ENCODINGS):
        shown = F.lower(token) if alphabet.endswith("f") else F.translate(token, "-_", "+/")
        one = let(shown, _judge(alphabet, apart))
        out = one if out is None else F.when(token.rlike(pattern), one).otherwise(out)
    return out


def _cube_root_z(x: Column, mean: Column, spread: Column) -> Column:
    """Normal deviate of a sum of squares with this mean and variance `spread`, by cube roots."""
    return let(spread / (9 * mean * mean), lambda v: (F.pow(x / mean, F.lit(1 / 3)) - (1 - v)) / F.sqrt(v))


def _judge(alphabet: str, apart: float) -> Callable[[Column], Column]:
    """The tests of one token, written in the alphabet."""
    k = len(alphabet)
    free, half = k - 1, k // 2
    begin = F.struct(F.lit(-1).alias("last"), *[F.lit(0.0).alias(x) for x in ("sum", "square", "lag", "high", "runs")])

    def step(a: Column, x: Column) -> Column:
        """Sums over characters as numbers, and over neighbours."""
        d, first = x.cast("double"), a["last"] < 0
        turn = F.when(~first & ((a["last"] >= half) == (x >= half)), 0.0).otherwise(1.0)
        return F.struct(
            x.alias("last"), (a["sum"] + d).alias("sum"), (a["square"] + d * d).alias("square"),
            (a["lag"] + F.when(first, F.lit(0.0)).otherwise(a["last"] * d)).alias("lag"),
            (a["high"] + (x >= half).cast("double")).alias("high"), (a["runs"] + turn).alias("runs"))

    def digits(s: Column) -> Column:
        return F.filter(F.transform(F.split(s, ""), lambda c: F.instr(F.lit(alphabet), c) - 1), lambda d: d >= 0)

    def spread_z(n: Column, high: Column, runs: Column) -> Column:
        def body(mean: Column) -> Column:
            return let((mean - 1) * (mean - 2) / (n - 1), lambda v: F.when(v > 0, (runs - mean) / F.sqrt(v)).otherwise(F.lit(9.0)))

        return let(1 + 2 * high * (n - high) / n, body)

    def lag_z(n: Column, m: Column, ends: Column) -> Column:
        c = m["sum"] / n
        square = m["square"] - m["sum"] * c
        lag = m["lag"] - c * (2 * m["sum"] - ends) + (n - 1) * c * c
        return F.when(square > 0, (lag / square + 1 / n) * F.sqrt(n)).otherwise(F.lit(9.0))

    def judge(s: Column) -> Column:
        n = F.length(s).cast("double")
        counts = F.array(*[(F.length(s) - F.length(F.replace(s, F.lit(x), F.lit("")))).cast("double") for x in alphabet])
        square = F.greatest(F.lit(0.0), F.aggregate(counts, F.lit(0.0), lambda a, c: a + c * c) * k / n - n)
        blocks = F.sequence(F.lit(0), F.floor((F.length(s) - 1) / LETTERS).cast("int"))
        sums = F.aggregate(blocks, begin, lambda a, b: F.aggregate(digits(F.substring(s, b * LETTERS + 1, F.lit(LETTERS))), a, step))
        ends = F.aggregate(digits(F.concat(F.left(s, F.lit(1)), F.right(s, F.lit(1)))), F.lit(0.0), lambda a, d: a + d)
        uniform = (F.lit(float(free)), F.lit(2.0 * free))
        beside = apart * n  # how far text lies from uniform at least

        def tests(m: Column, chi: Column) -> Column:
            z1, z2, z3 = _cube_root_z(chi, *uniform), spread_z(n, m["high"], m["runs"]), lag_z(n, m, ends)
            return F.least(F.lit(1.0), 3 * F.least(tail(z1), 2 * tail(F.abs(z2)), 2 * tail(F.abs(z3))))

        def both(chi: Column) -> Column:
            # noncentral chi-squared of the departure: mean free + beside, variance 2 free + 4 beside
            text = tail(-_cube_root_z(chi, free + beside, 2 * free + 4 * beside))
            return F.struct(let(sums, lambda m: tests(m, chi)).alias("p"), F.length(s).alias("length"), text.alias("text"))

        return let(square, both)

    return judge


def _level(p: Column) -> Column:
    """The p-value's place on the grid; greater is smaller."""
    return F.least(F.lit(DEEPEST), F.greatest(F.lit(0), F.floor(-F.log10(F.greatest(p, F.lit(1e-300))) * GRID))).cast("int")


def scanned(docs: DataFrame, text_col: str = "text") -> DataFrame:
    """docs with columns _text (null: empty), _base (array of spans) and _tokens (candidates
    with length class and the grid levels of both p-values)."""
    d = docs.withColumn("_text", F.coalesce(F.col(text_col).cast("string"), F.lit("")))
    d = d.withColumn("_assign", F.regexp_extract_all("_text", F.lit(ASSIGN), 0)).withColumn("_access", F.regexp_extract_all("_text", F.lit(ACCESS), 0))
    d = d.withColumn("_hex", F.regexp_extract_all("_text", F.lit(HEX), 0)).withColumn("_token", F.regexp_extract_all("_text", F.lit(TOKEN), 0))
    d = d.withColumn("_value", F.when(F.size("_assign") > 0, F.regexp_extract_all("_text", F.lit(ASSIGN), 2)))

    def spans(column: str, pattern: str, kind: int, keep: Column | None = None) -> Column:
        at = _spans_of(F.col("_text"), F.col(column), pattern)
        made = F.transform(at, lambda s: F.struct(s["start"].alias("start"), F.lit(kind).alias("kind"), s["stop"].alias("stop")))
        if keep is not None:
            made = F.transform(F.filter(F.zip_with(made, keep, lambda s, v: F.struct(s.alias("s"), v.alias("v"))), lambda x: F.length(x["v"]) >= ASSIGN_LENGTH), lambda x: x["s"])
        return F.when(F.size(column) > 0, made).otherwise(F.array().cast(f"array<{SPAN}>"))

    d = d.withColumn("_base", F.array_sort(F.concat(spans("_assign", ASSIGN, 0, F.col("_value")), spans("_access", ACCESS, 1), spans("_hex", HEX, 2))))
    judged = F.zip_with(_spans_of(F.col("_text"), F.col("_token"), TOKEN), F.transform("_token", _battery), lambda s, b: F.struct(
        s["start"].alias("start"), s["stop"].alias("stop"),
        F.floor(F.log2(b["length"].cast("double"))).cast("int").alias("class"), _level(b["p"]).alias("level"), _level(b["text"]).alias("likeness")))
    d = d.withColumn("_tokens", F.when(F.size("_token") > 0, judged).otherwise(F.array().cast(f"array<{CANDIDATE}>")))
    return d.drop("_assign", "_access", "_hex", "_token", "_value")


def declared(scan: DataFrame, level: str, rate: float) -> dict[int, int]:
    """Length class to the least level at which tokens are declared, by Benjamini-Hochberg
    over all tokens of the class on a grid of p-values. Sees one row a class and level: at
    most 32 times 401."""
    seen = scan.select(F.explode("_tokens").alias("t")).groupBy(F.col("t.class").alias("c"), F.col(f"t.{level}").alias("level")).agg(F.count("*").alias("n"))
    down = Window.partitionBy("c").orderBy(F.desc("level"))
    ranked = seen.withColumn("upto", F.sum("n").over(down)).withColumn("all", F.sum("n").over(Window.partitionBy("c")))
    hit = ranked.where(F.pow(F.lit(10.0), -F.col("level") / GRID) * F.col("all") <= rate * F.col("upto"))
    return {r["c"]: r["least"] for r in hit.groupBy("c").agg(F.min("level").alias("least")).collect()}


def calls(scan: DataFrame, rate: float) -> tuple[dict[int, int], dict[int, int]]:
    """The least levels of "not random" and of "not text"."""
    return declared(scan, "level", rate), declared(scan, "likeness", rate)


def _all_spans(cuts: tuple[dict[int, int], dict[int, int]]) -> Column:
    """Base spans, and tokens declared no text and not declared other than random, that lie in
    none of them."""
    limits = [F.create_map(*[F.lit(int(x)) for pair in c.items() for x in pair]) if c else F.create_map().cast("map<int,int>") for c in cuts]
    never = F.lit(DEEPEST + 1)
    passed = F.filter("_tokens", lambda t: (t["level"] < F.coalesce(limits[0][t["class"]], never)) & (t["likeness"] >= F.coalesce(limits[1][t["class"]], never)) & ~F.exists("_base", lambda b: (b["start"] <= t["start"]) & (t["stop"] <= b["stop"])))
    return F.array_sort(F.concat("_base", F.transform(passed, lambda t: F.struct(t["start"].alias("start"), F.lit(3).alias("kind"), t["stop"].alias("stop")))))


def _joined(spans: Column) -> Column:
    names = F.array(*map(F.lit, KINDS))
    return F.concat_ws(",", F.transform(spans, lambda s: F.concat_ws(":", names[s["kind"]], s["start"].cast("string"), s["stop"].cast("string"))))


def _number_of(kind: int) -> Column:
    """Spans of the kind. The function takes one parameter only: filter would give a second
    one, a default argument too, the place in the array."""
    return F.size(F.filter("spans", lambda s: s["kind"] == kind)).cast("long")


def find(docs: DataFrame, rate: float = 0.05, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """(doc_id, n_assign, n_access, n_hex, n_random, base, spans), one row per row of docs;
    base and spans are arrays of (start, kind number, stop) in characters.

    A null text counts as empty and has no spans; null ids and repeated rows are kept (each
    token counts in the error control as often as it stands); an empty table gives an empty
    result. Other columns are ignored, whatever their names.
    """
    plain = docs.select(F.col(id_col).cast("long").alias("doc_id"), F.col(text_col).alias("text"))
    seen = stored(scanned(plain).select("doc_id", "_base", "_tokens"))
    spans = seen.withColumn("spans", _all_spans(calls(seen, rate)))
    count = [_number_of(k).alias(f"n_{name}") for k, name in enumerate(KINDS)]
    return spans.select("doc_id", *count, F.col("_base").alias("base"), "spans")


def digest(found: DataFrame) -> DataFrame:
    """The counts, the SHA-256 of the base spans as text, and all spans as text."""
    return found.select("doc_id", "n_assign", "n_access", "n_hex", F.sha2(_joined(F.col("base")), 256).alias("base_sha256"), _joined(F.col("spans")).alias("spans"), "n_random")


def _reach(spans: Column) -> Column:
    """For each span of a list sorted by start, how far the spans before it reach (at first
    0); maxima go by blocks, so that many spans stay cheap."""
    def highest(part: Column) -> Column:
        return F.coalesce(F.array_max(F.transform(part, lambda s: s["stop"])), F.lit(0))

    tops = F.transform(F.sequence(F.lit(0), F.floor((F.size(spans) - 1) / BLOCK).cast("int")), lambda b: highest(F.slice(spans, b * BLOCK + 1, F.lit(BLOCK))))
    return let(tops, lambda t: F.transform(spans, lambda s, i: F.greatest(
        F.coalesce(F.array_max(F.slice(t, F.lit(1), F.floor(i / BLOCK).cast("int"))), F.lit(0)),
        highest(F.slice(spans, F.floor(i / BLOCK).cast("int") * BLOCK + 1, i % BLOCK)))))


def _masked(text: Column, spans: Column, mark: str) -> Column:
    """The text with the spans, overlapping ones as one, replaced. Pieces come from parts of
    bounded length, so that no piece costs a walk through the whole text."""
    def cut(parts: Column, a: Column, b: Column) -> Column:
        first, last = F.floor(a / PART).cast("int"), F.floor((b - 1) / PART).cast("int")
        pieces = F.transform(F.sequence(first, last), lambda k: let(F.greatest(a - k * PART, F.lit(0)), lambda begin: F.substring(F.get(parts, k), begin + 1, F.least(b - k * PART, F.lit(PART)) - begin)))
        return F.when(b > a, F.array_join(pieces, "")).otherwise(F.lit(""))

    def build(x: Column) -> Column:
        before = F.zip_with(x["spans"], x["reach"], lambda s, r: F.when(s["start"] >= r, F.concat(cut(x["parts"], r, s["start"]), F.lit(mark))).otherwise(F.lit("")))
        end = F.greatest(F.element_at(x["reach"], -1), F.element_at(x["spans"], -1)["stop"])
        return F.concat(F.array_join(before, ""), cut(x["parts"], end, x["length"]))

    parts = F.regexp_extract_all(text, F.lit(f"(?s)(.{{1,{PART}}})"), 1)
    return let(spans, lambda s: let(F.struct(s.alias("spans"), _reach(s).alias("reach"), parts.alias("parts"), F.length(text).alias("length")), build))


def redact(docs: DataFrame, rate: float = 0.05, text_col: str = "text", mark: str = "[SECRET]") -> DataFrame:
    """docs with every span, overlapping ones as one, replaced by the mark; a null text stays
    null. All columns keep their names, places and values, whatever their names. The scan is
    stored with the rows, so that it is done once."""
    rows = docs.select(F.struct(*[F.col(f"`{c}`") for c in docs.columns]).alias("_row"))
    seen = stored(scanned(rows, f"_row.`{text_col}`").drop("_text"))
    text = F.col(f"_row.`{text_col}`").cast("string")
    clean = F.when(F.size("_spans") == 0, text).otherwise(_masked(text, F.col("_spans"), mark))
    made = seen.withColumn("_spans", _all_spans(calls(seen, rate)))
    return made.select(*[F.when(text.isNotNull(), clean).alias(c) if c == text_col else F.col(f"_row.`{c}`").alias(c) for c in docs.columns])
