"""Benchmark decontamination by template windows.

A text becomes a list of tokens in which numbers, names and units (after a number) are typed placeholders. Windows of ``size``
template tokens of the benchmark are joined by hash with those of the documents. On each diagonal (the distance between the places
of equal windows) the slots are compared: values of one type must map one to one between item and document. A consistent
diagonal with enough tokens is a leak, exact or with other parameters. Everything is DataFrame functions.
"""

from __future__ import annotations

from dataclasses import dataclass

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from .common import Scratch, unused

# Unit names and symbols that count as a unit after a number.
UNITS = (
    "mm", "cm", "m", "km", "in", "inch", "inches", "ft", "foot", "feet", "yd", "yard", "yards", "mile", "miles", "mg", "g", "kg", "ton", "tons", "oz", "lb", "lbs", "pound", "pounds",
    "ml", "l", "liter", "liters", "litre", "litres", "gallon", "gallons", "s", "sec", "second", "seconds", "min", "minute", "minutes", "h", "hr", "hour", "hours", "day", "days",
    "week", "weeks", "month", "months", "year", "years", "percent", "dollar", "dollars", "euro", "euros", "cent", "cents", "degree", "degrees", "meter", "meters", "metre", "metres",
)
# Fixed value: marks that are taken off both ends of a token.
MARKS = ".,;:!?\"'()[]{}<>*_`"


@dataclass(frozen=True)
class LeakShape:
    size: int = 8
    least_literals: int = 5
    least_tokens: int = 13
    broadcast_windows: int = 1_000_000


def with_tokens(df: DataFrame, keep: list[str]) -> DataFrame:
    """``keep``, ``raw`` (the text divided at ASCII white space) and ``tokens`` (without the marks at their ends)."""
    flat = F.translate(F.coalesce("text", F.lit("")), "\t\n\u000b\f\r", "     ")
    raw = df.select(*keep, F.filter(F.split(flat, " "), lambda t: t != "").alias("raw"))
    return raw.select(*keep, "raw", F.transform("raw", lambda t: F.trim(t, F.lit(MARKS))).alias("tokens"))


def _digit(t: Column) -> Column:
    return F.substring(t, 1, 1).between("0", "9")


def _kind(t: Column, i: Column, literal: Column, placeholder) -> Column:
    """``literal``, or the placeholder of a number, of a unit after a number, or of a name: a capital not after a sentence's end."""
    before = F.get(F.col("tokens"), i - 1)
    unit = (i > 0) & _digit(before) & F.lower(t).isin(*UNITS)
    start = (i == 0) | F.substring(F.get(F.col("raw"), i - 1), -1, 1).isin(".", "!", "?")
    capital = (t != F.lower(t)) & (F.substring(t, 1, 1) != F.lower(F.substring(t, 1, 1)))
    return F.when(_digit(t), placeholder("n")).when(unit, placeholder("u")).when(capital & ~start, placeholder("a")).otherwise(literal)


def with_windows(df: DataFrame, shape: LeakShape, keep: list[str]) -> DataFrame:
    """``keep`` and ``hashes``, those of the windows of template tokens."""
    fixed = {"n": 11, "u": 12, "a": 13}
    each = with_tokens(df, keep).select(*keep, F.transform("tokens", lambda t, i: _kind(t, i, F.xxhash64(F.lower(t)), lambda k: F.lit(fixed[k]).cast("long"))).alias("w1"))
    # doubling: the hash of 2w tokens is that of two neighbours of w
    width = 1
    while 2 * width <= shape.size:
        col = F.col(f"w{width}")
        rest = F.greatest(F.size(col) - width, F.lit(0))
        each = each.withColumn(f"w{2 * width}", F.zip_with(F.slice(col, 1, rest), F.slice(col, width + 1, rest), lambda a, b: F.xxhash64(a, b)))
        width *= 2
    count = F.greatest(F.size("w1") - (shape.size - 1), F.lit(0))
    windows, at = None, 0
    while width:
        if shape.size & width:
            piece = F.slice(F.col(f"w{width}"), at + 1, count)
            windows = piece if windows is None else F.zip_with(windows, piece, lambda a, b: F.xxhash64(a, b))
            at += width
        width //= 2
    return each.select(*keep, windows.alias("hashes"))


def with_slots(df: DataFrame, keep: list[str]) -> DataFrame:
    """``keep``, ``values`` (lower-case tokens) and ``kinds`` (n, u, a, or empty for a literal)."""
    kinds = F.transform("tokens", lambda t, i: _kind(t, i, F.lit(""), F.lit))
    return with_tokens(df, keep).select(*keep, F.transform("tokens", F.lower).alias("values"), kinds.alias("kinds"))


def _exact_copies(source: DataFrame, slots: DataFrame, places: DataFrame, shape: LeakShape, scratch: Scratch) -> DataFrame | None:
    """Leaks by windows of lower-case tokens, for items whose template windows cover too little; None if there is no such item.

    The first template window does not count as covering, as the kind of its first token depends on what stands before the
    copy. A window is as long as the item, ``size`` at most; so an item of one word is found wherever the word stands.
    """
    need = F.least(F.lit(shape.least_tokens), F.size("item_values"))
    cover = lambda s: F.size(F.array_distinct(F.flatten(F.transform(s, lambda p: F.sequence(p, p + (shape.size - 1))))))
    starts = places.where("item_at > 0").groupBy("item_body").agg(F.collect_set("item_at").alias("starts"))
    short = slots.join(starts, "item_body", "left").where(F.coalesce(cover("starts"), F.lit(0)) < need).where(F.size("item_values") > 0)
    short = scratch.write(short.select("item_id", "item_body", "item_values", F.least(F.lit(shape.size), F.size("item_values")).alias("width")), "short")
    widths = sorted(r["width"] for r in short.select("width").distinct().collect())  # ``size`` rows at most
    if not widths:
        return None

    def hashes(values: str, width: int) -> Column:
        at = F.when(F.size(values) >= width, F.sequence(F.lit(0), F.size(values) - width))
        return F.posexplode_outer(F.transform(at, lambda i: F.xxhash64(F.slice(values, i + 1, width))))

    tokens = with_slots(source, ["doc_id", "body"]).select("doc_id", "body", "values")
    met = None
    for width in widths:
        own = short.where(F.col("width") == width).select("item_body", hashes("item_values", width).alias("item_at", "hash")).where("hash is not null")
        small = own.limit(shape.broadcast_windows + 1).count() <= shape.broadcast_windows
        one = tokens.select("doc_id", "body", hashes("values", width).alias("at", "hash")).join(F.broadcast(own) if small else own, "hash")
        one = one.select("doc_id", "body", "item_body", "item_at", (F.col("at") - F.col("item_at")).alias("diagonal"))
        met = one if met is None else met.unionByName(one)
    diagonals = scratch.write(met.groupBy("doc_id", "body", "item_body", "diagonal").agg(F.sort_array(F.collect_set("item_at")).alias("starts")), "copies")
    texts = with_slots(source.join(diagonals.select("body").distinct(), "body", "left_semi"), ["body"]).select("body", "values").dropDuplicates(["body"])
    both = diagonals.join(texts, "body").join(short, "item_body")
    covered = F.array_distinct(F.flatten(F.transform("starts", lambda s: F.sequence(s, s + (F.col("width") - 1)))))
    both = both.withColumn("covered", covered).where(F.size("covered") >= need)
    both = both.where(F.forall("covered", lambda p: F.get("item_values", p) == F.get("values", p + F.col("diagonal").cast("int"))))
    found = both.groupBy("doc_id", "item_id").agg(F.sum(F.size("starts")).cast("long").alias("n_windows"), F.max(F.size("covered")).cast("long").alias("n_tokens"))
    return found.withColumn("exact", F.lit(True))


def find_leaks(docs: DataFrame, benchmark: DataFrame, shape: LeakShape = LeakShape(), doc_id: str = "doc_id", item_id: str = "item_id") -> DataFrame:
    """(doc_id, item_id, n_windows, n_tokens, exact) for each document that holds a consistent part of a benchmark item.

    ``n_windows`` counts equal windows on consistent diagonals, ``n_tokens`` is the largest number of item tokens that one
    of them covers, ``exact`` says whether its slots have the item's own values. At least ``least_tokens`` tokens (the whole
    item, if it has fewer) must be covered. Template windows with fewer literals than ``least_literals`` identify nothing and
    are not joined; items that the others cannot cover are also found by exact copies, see ``_exact_copies``. Null texts have no tokens; a null id is kept as it is;
    repeated rows give one row; empty tables give an empty result; other columns are not read.
    """
    items = benchmark.select(F.col(f"`{item_id}`").alias("item_id"), F.col("text").alias("text"))
    scratch = Scratch(docs.sparkSession, "leaks")
    items = items.withColumn("item_body", F.xxhash64("item_id", "text"))
    slots = with_slots(items, ["item_id", "item_body"]).withColumnsRenamed({"values": "item_values", "kinds": "item_kinds"}).dropDuplicates(["item_body"])
    slots = scratch.write(slots, "items")
    places = with_windows(items, shape, ["item_body"]).dropDuplicates(["item_body"]).select("item_body", F.posexplode_outer("hashes").alias("item_at", "hash"))
    places = places.where("hash is not null").join(slots, "item_body")
    literal = F.size(F.filter(F.slice("item_kinds", F.col("item_at") + 1, shape.size), lambda k: k == ""))
    places = scratch.write(places.where(literal >= shape.least_literals).select("item_body", "item_at", "hash"), "places")

    source = docs.select(F.col(f"`{doc_id}`").alias("doc_id"), F.col("text").alias("text")).withColumn("body", F.xxhash64("doc_id", "text"))
    # the outer form: the inner one makes Catalyst push size(hashes) > 0 below all steps, with each of them copied into it
    windows = with_windows(source, shape, ["doc_id", "body"]).select("doc_id", "body", F.posexplode_outer("hashes").alias("at", "hash"))
    # the benchmark's windows are broadcast only while their number is below the bound
    small = places.limit(shape.broadcast_windows + 1).count() <= shape.broadcast_windows
    met = windows.join(F.broadcast(places) if small else places, "hash")
    diagonals = met.groupBy("doc_id", "body", "item_body", (F.col("at") - F.col("item_at")).alias("diagonal")).agg(F.sort_array(F.collect_set("item_at")).alias("starts"))
    diagonals = scratch.write(diagonals, "diagonals")
    matched = scratch.write(diagonals.select("body").distinct(), "matched")

    tokens = with_slots(source.join(matched, "body", "left_semi"), ["body"]).select("body", "values").dropDuplicates(["body"])
    both = diagonals.join(tokens, "body").join(slots, "item_body")
    covered = F.array_distinct(F.flatten(F.transform("starts", lambda s: F.sequence(s, s + (shape.size - 1)))))
    both = both.withColumn("covered", covered)
    pairs_of = F.transform(
        F.filter("covered", lambda p: F.get("item_kinds", p) != ""),
        lambda p: F.struct(F.get("item_kinds", p).alias("kind"), F.get("item_values", p).alias("own"), F.get("values", p + F.col("diagonal").cast("int")).alias("other")),
    )
    both = both.withColumn("slots", F.array_distinct(pairs_of))
    pairs = F.size("slots")
    one_to_one = (F.size(F.array_distinct(F.transform("slots", lambda s: F.struct(s["kind"], s["own"])))) == pairs) & (F.size(F.array_distinct(F.transform("slots", lambda s: F.struct(s["kind"], s["other"])))) == pairs)
    enough = F.size("covered") >= F.least(F.lit(shape.least_tokens), F.size("item_values"))
    kept = both.where(one_to_one & enough).select("doc_id", "item_id", F.size("starts").alias("windows"), F.size("covered").alias("tokens"), F.forall("slots", lambda s: s["own"] == s["other"]).alias("same"))
    kept = kept.distinct().groupBy("doc_id", "item_id").agg(F.sum("windows").cast("long").alias("n_windows"), F.max("tokens").cast("long").alias("n_tokens"), F.max("same").alias("exact"))
    copies = _exact_copies(source, slots, places, shape, scratch)
    if copies is not None:
        # a pair that both ways find keeps the larger counts
        kept = kept.unionByName(copies).groupBy("doc_id", "item_id").agg(F.max("n_windows").alias("n_windows"), F.max("n_tokens").alias("n_tokens"), F.max("exact").alias("exact"))
    return kept.select(F.col("doc_id").alias(doc_id), F.col("item_id").alias(item_id), "n_windows", "n_tokens", "exact")


def drop_leaks(docs: DataFrame, benchmark: DataFrame, shape: LeakShape = LeakShape()) -> DataFrame:
    """``docs`` without the documents that hold a leak; rows with a null id are kept unless they hold one."""
    own = unused("leak_id", docs.columns)
    leaks = find_leaks(docs, benchmark, shape).select(F.col("doc_id").alias(own)).distinct()
    return docs.join(leaks, docs["doc_id"].eqNullSafe(leaks[own]), "left_anti")
