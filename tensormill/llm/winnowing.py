"""Benchmark decontamination by winnowing, in DataFrame functions only (operator 2).

Words of a text become hashes, k words in a row a k-gram hash; of every window of w neighbouring k-grams the smallest hash is
kept as fingerprint. With k + w - 1 equal to the length of a benchmark window, every shared span of that length has a common
fingerprint, so joining fingerprints of documents and benchmark finds each document that holds a window. Hits are then
extended: the windows around each common fingerprint are compared word by word with the benchmark's own windows.

A benchmark item with fewer words than a window is one window of its own length; each such length present gets its own
fingerprints. The benchmark side is broadcast if its written size is below ``BROADCAST_BYTES``, else joined by shuffle.

Defined results: null text has no words; a null item text has no windows; an item without id counts for hits, not among the
items; equal items each count; documents that repeat, or share an id with another text, get results of their own text; an empty
benchmark leaves every document clean; further columns of either table are ignored.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from tensormill.llm.common import Kept, byte_size

GAP = r"[\x00-\x2F\x3A-\x60\x7B-\x7F]+"
UPPER, LOWER = "ABCDEFGHIJKLMNOPQRSTUVWXYZ", "abcdefghijklmnopqrstuvwxyz"
WINDOW, GRAM = 10, 4
BROADCAST_BYTES = 32 << 20
#: A fingerprint's position takes this many low bits, its hash the rest.
PLACE_BITS = 24


def let(value: Column, body) -> Column:
    """``body(value)`` with the value computed once; the optimizer would put its expression in each place that uses a column."""
    return F.get(F.transform(F.array(value), body), F.lit(0))


def words_of(text: Column) -> Column:
    """Splitting at what is no part of a word is much faster here than extracting words."""
    known = F.coalesce(text, F.lit(""))
    # lower() does the same where all is ASCII, and faster
    lowered = F.when(F.octet_length(known) == F.length(known), F.lower(known)).otherwise(F.translate(known, UPPER, LOWER))
    return F.array_remove(F.split(lowered, GAP), "")


def fingerprints(hashes: Column, n: Column, length: int) -> Column:
    """Array of longs (hash and place) of the winnowed k-grams for windows of ``length`` words; empty if there are fewer words."""
    k = min(GRAM, length)
    w = length - k + 1

    def packed(i: Column) -> Column:
        gram = F.xxhash64(*(F.get(hashes, i + j if j else i) for j in range(k)))
        return F.shiftleft(gram, PLACE_BITS).bitwiseOR((i % (1 << PLACE_BITS)).cast("long"))

    def doubled(found: Column, span: int) -> Column:
        # sliding minimum by doubling: spans 1, 2, 4, ... then the rest
        if span == w:
            return F.array_distinct(found) if w > 1 else found
        shift = min(span, w - span)
        ahead = F.slice(found, shift + 1, F.size(found) - shift)
        merged = F.zip_with(F.slice(found, 1, F.size(found) - shift), ahead, lambda a, b: F.least(a, b))
        return let(merged, lambda m: doubled(m, span + shift))

    chosen = let(F.transform(F.sequence(F.lit(0), n - k), packed), lambda g: doubled(g, 1))
    return F.when(n >= length, chosen).otherwise(F.array().cast("array<bigint>"))


def windows_about(words: Column, n: Column, places: Column, length: int) -> Column:
    """The windows (length, start, span) of ``length`` words around places of that length."""
    reach = length - min(GRAM, length)
    own = F.transform(F.filter(places, lambda p: p["length"] == length), lambda p: p["place"])
    # places are known up to the low bits only; a longer text has further places that share them
    every = F.flatten(F.transform(own, lambda p: F.sequence(p, F.greatest(p, n - 1), F.lit(1 << PLACE_BITS))))
    about = F.array_distinct(F.flatten(F.transform(every, lambda p: F.sequence(F.greatest(p - reach, F.lit(0)), p))))
    valid = F.filter(about, lambda s: s + length <= n)
    return F.transform(valid, lambda s: F.struct(F.lit(length).alias("length"), s.alias("start"), F.array_join(F.slice(words, s + 1, length), " ").alias("span")))


def tagged(packed: Column, length: int) -> Column:
    return F.transform(packed, lambda p: F.struct(F.lit(length).alias("length"), p.alias("packed")))


def covered(spans: Column) -> Column:
    """Words inside any of the spans (start, stop), which are sorted by start."""
    state = F.struct(F.lit(0).alias("n"), F.lit(0).alias("to"))
    step = lambda s, x: F.struct((s["n"] + F.greatest(x["stop"] - F.greatest(x["start"], s["to"]), F.lit(0))).alias("n"), F.greatest(s["to"], x["stop"]).alias("to"))
    return F.aggregate(spans, state, step, lambda s: s["n"].cast("long"))


def decontaminate(spark: SparkSession, docs: DataFrame, benchmark: DataFrame, id_col: str = "doc_id", item_col: str = "item_id", window: int = WINDOW) -> DataFrame:
    """(id, text_key, n_words, n_hit, items array<string>) of every row of ``docs``; ``text_key`` is xxhash64 of the text."""
    kept = Kept(spark)
    # the benchmark's windows with the items that hold each, and its fingerprints
    items = benchmark.select(F.col(item_col).cast("string").alias("item"), words_of(F.col("text")).alias("words")).filter(F.size("words") > 0)
    items = items.withColumn("n", F.size("words")).withColumn("length", F.least("n", F.lit(window)))
    starts = F.sequence(F.lit(0), F.col("n") - F.col("length"))
    spans = items.select("item", "length", F.explode(F.transform(starts, lambda s: F.array_join(F.slice("words", s + 1, F.col("length")), " "))).alias("span"))
    known = kept.put(spans.distinct(), "windows")  # a row for each window and item: a window of very many items is no long list
    lengths = [r.length for r in known.select("length").distinct().orderBy("length").collect()]  # at most ``window`` of them
    texts = docs.select(F.col(id_col).alias("id"), F.col("text"), F.xxhash64(F.col("text")).alias("text_key"))
    if not lengths:
        none = F.array().cast("array<string>")
        return texts.select(F.col("id").alias(id_col), "text_key", F.size(words_of(F.col("text"))).cast("long").alias("n_words"), F.lit(0).cast("long").alias("n_hit"), none.alias("items"))

    def prints(frame: DataFrame, words: Column, carried: list[str]) -> DataFrame:
        hashes = F.transform(words, lambda x: F.xxhash64(x))
        if len(lengths) == 1:  # without a struct for each
            out = frame.select(*carried, F.explode(let(hashes, lambda h: fingerprints(h, F.size(h), lengths[0]))).alias("packed")).withColumn("length", F.lit(lengths[0]))
        else:
            every = let(hashes, lambda h: F.concat(*(tagged(fingerprints(h, F.size(h), x), x) for x in lengths)))
            out = frame.select(*carried, F.explode(every).alias("p")).select(*carried, "p.length", "p.packed")
        return out.select(*carried, "length", F.shiftright("packed", PLACE_BITS).alias("print"), F.col("packed").bitwiseAND((1 << PLACE_BITS) - 1).cast("int").alias("place"))

    item_prints = kept.put(prints(items, F.col("words"), []).select("length", "print").distinct(), "prints")
    small = lambda f: F.broadcast(f) if byte_size(f) <= BROADCAST_BYTES else f
    doc_prints = prints(texts, words_of(F.col("text")), ["id", "text_key"])
    common = doc_prints.join(small(item_prints), ["length", "print"], "left_semi")
    # one row per text: copies with the same id are found once
    hits = kept.put(common.groupBy("id", "text_key").agg(F.collect_set(F.struct("length", "place")).alias("places")), "hits")

    # extension: all windows that hold a common fingerprint, compared in full
    mine = hits.select(F.col("id").alias("hit_id"), F.col("text_key").alias("hit_key"), "places")
    joined = texts.join(mine, (F.col("text_key") == F.col("hit_key")) & F.col("id").eqNullSafe(F.col("hit_id")))
    around = let(words_of(F.col("text")), lambda w: F.concat(*(windows_about(w, F.size(w), F.col("places"), x) for x in lengths)))
    asked = joined.select("id", "text_key", F.explode(around).alias("w")).select("id", "text_key", "w.*").distinct()
    true_hits = kept.put(asked.join(small(known.select("length", "span").distinct()), ["length", "span"], "left_semi"), "true_hits")
    stretches = true_hits.groupBy("id", "text_key").agg(F.sort_array(F.collect_set(F.struct("start", (F.col("start") + F.col("length")).alias("stop")))).alias("spans"))
    # the items come to a text once for each of its windows
    held = true_hits.select("id", "text_key", "length", "span").distinct().join(small(known), ["length", "span"])
    held = held.groupBy(F.col("id").alias("held_id"), F.col("text_key").alias("held_key")).agg(F.array_sort(F.collect_set("item")).alias("items"))
    both = stretches.join(held, (F.col("text_key") == F.col("held_key")) & F.col("id").eqNullSafe(F.col("held_id")))
    per_doc = kept.put(both.select(F.col("id").alias("hit_id"), F.col("text_key").alias("hit_key"), covered(F.col("spans")).alias("n_hit"), "items"), "per_doc")
    kept.drop("hits", "true_hits", "windows", "prints")
    sizes = docs.select(F.col(id_col).alias("id"), F.xxhash64("text").alias("text_key"), F.size(words_of(F.col("text"))).cast("long").alias("n_words"))
    out = sizes.join(per_doc, (F.col("text_key") == F.col("hit_key")) & F.col("id").eqNullSafe(F.col("hit_id")), "left")
    return out.select(F.col("id").alias(id_col), "text_key", "n_words", F.coalesce("n_hit", F.lit(0)).cast("long").alias("n_hit"), F.coalesce("items", F.array().cast("array<string>")).alias("items"))
