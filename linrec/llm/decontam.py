"""Benchmark decontamination: SimHash of item-sized windows, multi-index Hamming blocks, exact verification.

Only DataFrame expressions are used.  Texts are lower-cased words (runs of digits,
letters and non-ASCII characters).  For each benchmark item of ``n`` words the
windows of ``n`` words of a document are its possible copies.  A window of ``m'``
shingles of five words that reaches the threshold shares ``0.8 (m + m') / 1.8`` of them
with the item's ``m``, so windows with as many places of shared shingles, in
whatever order, are fingerprinted; none that reaches the threshold is left out.

Fingerprints have 64 bits, cut into four blocks of 16.  Two fingerprints within a
distance of 15 differ in one of the blocks by at most 3 bits; items are indexed
under all values within 3 bits of each of their blocks and windows probe with their
own four, so every pair within that distance is found, and most of those a few bits
farther apart.  Whatever the index finds is verified by the weighted Jaccard similarity
of the shingles, weights being multiplicities.
"""

from __future__ import annotations

from itertools import combinations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from linrec.llm.common import BROADCAST_ROWS, materialize, maybe_broadcast, unused

SHINGLE, PERCENT = 5, 80
BLOCKS, WIDTH, PER_BLOCK = 4, 16, 3
#: The distance up to which the index finds every pair.
RADIUS = BLOCKS * (PER_BLOCK + 1) - 1
#: Most lead words of items that are held as literals in an expression.
LITERALS = 20_000
#: Fixed masks of a block: every pattern of at most PER_BLOCK flipped bits.
_MASKS = [sum(1 << b for b in bits) for k in range(PER_BLOCK + 1) for bits in combinations(range(WIDTH), k)]
_SEPARATORS = "[\\x00-\\x2F\\x3A-\\x60\\x7B-\\x7F]+"


def words_of(text: Column) -> Column:
    return F.array_remove(F.split(F.lower(F.coalesce(text, F.lit(""))), _SEPARATORS), "")


def _hashed(words: Column) -> Column:
    return F.transform(words, lambda w: F.xxhash64(w))


def shingles_of(hashes: Column, size: int = SHINGLE) -> Column:
    """Hashes of the runs of ``size`` word hashes; an array of fewer is one run, an empty one none."""
    n = F.size(hashes)
    runs = F.transform(F.sequence(F.lit(0), n - size), lambda i: F.xxhash64(*(F.get(hashes, i + d) for d in range(size))))
    return F.when(n >= size, runs).when(n > 0, F.array(F.xxhash64(hashes))).otherwise(F.array().cast("array<bigint>"))


def simhash(hashes: Column) -> Column:
    """64-bit SimHash of the word hashes of an array, each place counting once.

    One pass counts all bits, four to a sum in fields of 16 bits; two to a sum, in
    fields of 32 bits, in an array of 2**16 places or more.
    """
    return F.when(F.size(hashes) < 1 << 16, _majority(hashes, 16)).otherwise(_majority(hashes, 32))


def _majority(hashes: Column, width: int) -> Column:
    """The bits that more than half of the hashes have; ``width`` bits hold a count."""
    half = F.floor(F.size(hashes) / 2)
    ones = F.lit(sum(1 << at for at in range(0, 64, width)))
    right = lambda x, n: F.call_function("shiftrightunsigned", x, n)

    def count(sums: Column, h: Column) -> Column:
        """The k-th sum counts the bits k, k + width, ..."""
        return F.transform(sums, lambda x, k: x + right(h, k).bitwiseAND(ones))

    def bits(sums: Column) -> Column:
        def one(b: Column) -> Column:
            n = right(F.get(sums, F.pmod(b, F.lit(width)).cast("int")), (b - F.pmod(b, F.lit(width))).cast("int")).bitwiseAND(F.lit((1 << width) - 1))
            return F.call_function("shiftleft", (n > half).cast("long"), b)

        return F.aggregate(F.sequence(F.lit(0), F.lit(63)), F.lit(0).cast("long"), lambda acc, b: acc.bitwiseOR(one(b)))

    return F.aggregate(hashes, F.array_repeat(F.lit(0).cast("long"), width), count, bits)


def _block(print_: Column, k: int) -> Column:
    return F.shiftrightunsigned(print_, WIDTH * k).bitwiseAND(F.lit((1 << WIDTH) - 1)).cast("int")


def _slack(n: Column) -> Column:
    """How many shingles of an item of ``n`` words a copy may miss; a document shorter than the item the most."""
    m = F.greatest(n - (SHINGLE - 1), F.lit(1))
    return F.floor(m * (100 - PERCENT) / 100).cast("int")


def overlap(a: Column, b: Column) -> Column:
    """Elements that two arrays share, with multiplicity."""
    plain = (F.size(F.array_distinct(a)) == F.size(a)) & (F.size(F.array_distinct(b)) == F.size(b))
    return F.when(plain, F.size(F.array_intersect(a, b))).otherwise(_weighted_overlap(a, b))


def _weighted_overlap(a: Column, b: Column) -> Column:
    return F.aggregate(F.array_intersect(a, b), F.lit(0), lambda acc, x: acc + F.least(F.size(F.filter(a, lambda y: y == x)), F.size(F.filter(b, lambda y: y == x))))


def benchmark_items(benchmark: DataFrame) -> DataFrame:
    """``item_id, n, hashes, shingles, print`` of every item with words; ``benchmark`` has ``item_id, text``."""
    items = benchmark.select("item_id", words_of(F.col("text")).alias("words")).where(F.size("words") > 0)
    items = items.select("item_id", "words", F.size("words").alias("n"), _hashed(F.col("words")).alias("hashes"))
    return items.withColumn("shingles", shingles_of(F.col("hashes"))).withColumn("print", simhash(F.col("hashes")))


def _leads(items: DataFrame) -> list[str] | None:
    """Words of which a document with a copy of any item has at least one; None if they are too many for literals.

    At most ``_slack`` shingles of an item miss in a copy, and a word that misses
    takes a shingle with it, so of ``_slack + 1`` different words of an item one is in the copy.
    The longest words are taken, as they are rare.
    """
    by_length = F.array_sort(F.array_distinct("words"), lambda x, y: F.when(F.length(x) > F.length(y), -1).when(F.length(x) < F.length(y), 1).when(x < y, -1).when(x > y, 1).otherwise(0))
    words = items.select(F.explode(F.slice(by_length, 1, _slack(F.col("n")) + 1)).alias("w")).distinct().limit(LITERALS + 1).collect()
    return sorted(r["w"] for r in words) if len(words) <= LITERALS else None


def find_copies(docs: DataFrame, benchmark: DataFrame) -> DataFrame:
    """``doc_id, text_hash, item_id, start, n_words, similarity, distance``: the best window of every document row for every item with a copy in it.

    ``docs`` has ``doc_id, text``.  A window at word ``start`` is a copy from a
    similarity of 0.8 on (``100 * shared >= 80 * union``); of several the most
    similar, then the first is given.  A document shorter than an item is one
    window.  Items of fewer than five words have one shingle.  Null or empty texts
    and items have no copies; repeated rows give repeated results.
    """
    items = materialize(benchmark_items(benchmark), "items")
    leads = _leads(items)
    rows = docs.select("doc_id", F.xxhash64("text").alias("text_hash"), words_of(F.col("text")).alias("words"))
    if leads is not None:
        rows = rows.where(F.exists("words", lambda w: w.isin(leads)) if leads else F.lit(False))
    rows = rows.where(F.size("words") > 0).select(F.monotonically_increasing_id().alias("row"), "doc_id", "text_hash", _hashed(F.col("words")).alias("hashes"))
    rows = materialize(rows, "suspects")

    # places where a document and an item share a shingle, for shingles as long as the items allow
    probes = items.select("item_id", "n", F.size("shingles").alias("m"), F.least("n", F.lit(SHINGLE)).alias("size"), F.explode(F.array_distinct("shingles")).alias("shingle"))
    probes = materialize(probes, "probes")
    sizes = sorted(r["size"] for r in probes.select("size").distinct().collect())  # 1 to 5
    length = F.size("hashes")
    places = None
    for size in sizes:
        runs = rows.where(length >= size) if size < SHINGLE else rows
        # a document shorter than the shingle is one window anyway, found through the runs that it has
        found = runs.select("row", length.alias("words"), F.posexplode(shingles_of(F.col("hashes"), size)).alias("p", "shingle"), F.lit(size).alias("size"))
        places = found if places is None else places.union(found)
    if places is None:
        return rows.join(items, F.lit(False)).select(*_result_columns())
    hits = places.join(maybe_broadcast(probes), ["size", "shingle"])
    shared = hits.groupBy("row", "words", "item_id", "n", "m", "size").agg(F.array_sort(F.collect_set("p")).alias("at"))
    span = F.greatest(F.least("n", "words") - F.col("size") + 1, F.lit(1))  # shingles of a window
    need = F.ceil((F.col("m") + span) * PERCENT / (100 + PERCENT)).cast("int")
    shared = shared.withColumn("span", span).withColumn("need", need).where(F.size("at") >= F.col("need"))

    def holding(k: Column) -> Column:
        """Starts of the windows that hold ``need`` places from the k-th on."""
        first = F.greatest(F.get("at", k + F.col("need") - 1) - F.col("span") + 1, F.lit(0))
        return F.struct(first.alias("first"), F.least(F.get("at", k), F.greatest(F.col("words") - F.col("n"), F.lit(0))).alias("last"))

    ranges = F.filter(F.transform(F.sequence(F.lit(0), F.size("at") - F.col("need")), holding), lambda x: x["first"] <= x["last"])
    windows = shared.select("row", "n", F.explode(ranges).alias("x")).select("row", "n", "x.first", "x.last").distinct()
    windows = windows.select("row", "n", F.explode(F.sequence("first", "last")).alias("start")).distinct()
    # the windows are few and go to the documents; the documents' words, as large as the input, are read once more and stay where they are
    near_windows = maybe_broadcast(materialize(windows, "windows"))
    cut = rows.join(near_windows, "row").select("row", "doc_id", "text_hash", "n", "start", F.slice("hashes", F.col("start") + 1, F.col("n")).alias("window"))
    marked = materialize(cut.withColumn("print", simhash(F.col("window"))), "marked")

    index = items.select(
        "item_id", "n", F.col("print").alias("item_print"), F.col("shingles").alias("item_shingles"), F.explode(F.array(*(F.struct(F.lit(k).alias("block"), _block(F.col("print"), k).alias("own")) for k in range(BLOCKS)))).alias("b")
    )
    masks = F.array(*(F.lit(m) for m in _MASKS))
    index = index.select("item_id", "n", "b.block", F.explode(F.transform(masks, lambda m: m.bitwiseXOR(F.col("b.own")))).alias("value"))
    if items.count() * BLOCKS * len(_MASKS) <= BROADCAST_ROWS:
        index = F.broadcast(index)
    keys = F.array(*(F.struct(F.lit(k).alias("block"), _block(F.col("print"), k).alias("value")) for k in range(BLOCKS)))
    probing = marked.select("row", "start", "n", F.explode(keys).alias("k")).select("row", "start", "n", "k.block", "k.value")
    pairs = probing.join(index, ["n", "block", "value"]).select("row", "start", "n", "item_id").distinct()
    full = items.select("item_id", F.col("print").alias("item_print"), F.col("shingles").alias("item_shingles"))
    near = marked.join(pairs, ["row", "start", "n"]).join(maybe_broadcast(full), "item_id").withColumn("distance", F.bit_count(F.col("print").bitwiseXOR(F.col("item_print"))))
    own = shingles_of(F.col("window"))
    judged = near.withColumn("own", own).withColumn("shared", overlap(F.col("own"), F.col("item_shingles")))
    union = F.size("own") + F.size("item_shingles") - F.col("shared")
    copies = judged.where(F.col("shared") * 100 >= union * PERCENT).select("row", "doc_id", "text_hash", "item_id", "start", F.size("window").alias("n_words"), (F.col("shared") / union).alias("similarity"), "distance")
    best = copies.groupBy("row", "item_id").agg(F.min(F.struct((-F.col("similarity")).alias("less"), "start", "n_words", "distance", "doc_id", "text_hash")).alias("best"))
    return best.select("best.doc_id", "best.text_hash", "item_id", "best.start", "best.n_words", (-F.col("best.less")).alias("similarity"), "best.distance")


def _result_columns() -> list[Column]:
    return [F.col("doc_id"), F.col("text_hash"), F.col("item_id"), F.lit(0).alias("start"), F.lit(0).alias("n_words"), F.lit(0.0).alias("similarity"), F.lit(0).alias("distance")]


def decontaminate(docs: DataFrame, benchmark: DataFrame) -> DataFrame:
    """The rows of ``docs``, all columns, without those that hold a copy of an item; null and empty texts stay, repeated rows go together."""
    own_id, own_hash = unused(docs.columns, "__id", "__hash")
    gone = find_copies(docs, benchmark).select(F.col("doc_id").alias(own_id), F.col("text_hash").alias(own_hash)).distinct()
    same = (F.xxhash64("text") == F.col(own_hash)) & F.col("doc_id").eqNullSafe(F.col(own_id))
    return docs.join(maybe_broadcast(materialize(gone, "contaminated")), same, "left_anti")
