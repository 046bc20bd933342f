"""Benchmark passages in documents: SimHash windows of item size, multi-index search, exact check.

DataFrame functions only.
"""

from __future__ import annotations

from functools import reduce

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from segdedup.llm.common import checkpointed

SHINGLE, SIMILARITY = 5, 0.8
#: Items of more words are looked for by equal parts of at most so many, which bounds a window.
LONG = 64
#: Fingerprints of 64 bits, in 8 blocks: within 23 bits, some block differs by at most 2 bits.
BLOCKS, RADIUS = 8, 23
_SLIPS = RADIUS // BLOCKS
#: Parts of items up to which their shingles and index entries (297 rows a part) are sent to all tasks.
MOST_ITEMS = 1_000
#: Words, and shingles, of items that stand in the plan as sets; beyond, documents are joined with their own few.
MOST_LITERALS = 20_000
#: Words of items that are sent to all tasks; beyond, Spark joins by shuffle.
MOST_WORDS = 200_000
_ONES = 0x0001000100010001


def words(text: Column) -> Column:
    """Lower-cased words of a text; empty for null."""
    parts = F.split(F.lower(text), r"[\x20\x09-\x0D]+", -1)
    return F.coalesce(F.filter(parts, lambda w: w != ""), F.array().cast("array<string>"))


def shingles(tokens: Column, width: Column) -> Column:
    """64-bit ids of all runs of ``width`` words, in order."""
    n = F.size(tokens) - width + 1
    return F.when(n >= 1, F.transform(F.sequence(F.lit(1), n), lambda i: F.xxhash64(F.slice(tokens, i, width)))).otherwise(F.array().cast("array<bigint>"))


def fingerprint(ids: Column) -> Column:
    """SimHash: bit k is set if more than half of the ids have it.

    Sixteen sums, each holding the counts of four bits in lanes of 16 bits: exact up to 16,383
    ids, and no window has more than LONG.
    """
    half = F.floor(F.size(ids) / 2).cast("long")

    def adding(k: int):
        return lambda total, h: total + F.shiftrightunsigned(h, k).bitwiseAND(F.lit(_ONES))

    bits = []
    for k in range(16):
        counts = F.aggregate(ids, F.lit(0).cast("long"), adding(k))
        over = F.shiftrightunsigned(counts + (F.lit(16383) - half) * F.lit(_ONES), 14).bitwiseAND(F.lit(_ONES))
        bits.append(F.shiftleft(over, k))
    return reduce(lambda a, b: a.bitwiseOR(b), bits)


def block(value: Column, number: int) -> Column:
    return F.shiftrightunsigned(value, 8 * number).bitwiseAND(F.lit(255)).cast("int")


def _bounded(df: DataFrame, rows: int, most: int) -> DataFrame:
    return F.broadcast(df) if rows <= most else df


def items(benchmark: DataFrame) -> DataFrame:
    """(item_id, piece, words, n, width, ids, item_fp, set, weights, total, other): the items' parts, ready to compare.

    An item of up to LONG words is one part. Every different text of an id is an item, and a
    null id is one like others; items without words are left out. A shingle weighs
    1 + ln(N / number of parts that hold it), for N parts; one that the part lacks weighs
    ``other`` = 1 + ln(N).
    """
    rows = benchmark.select(F.col("item_id").cast("long").alias("item_id"), words(F.col("text")).alias("all")).where(F.size("all") > 0).distinct()
    cuts = F.ceil(F.size("all") / LONG).cast("int")
    cut = lambda i: F.floor(i * F.size("all") / F.col("cuts")).cast("int")
    each = rows.withColumn("cuts", cuts).select("*", F.explode(F.sequence(F.lit(0), F.col("cuts") - 1)).alias("i"))
    name = F.xxhash64(F.concat_ws("\x1f", F.coalesce(F.col("item_id").cast("string"), F.lit("")), F.col("i").cast("string"), F.array_join("all", " ")))
    plain = each.select("item_id", name.alias("piece"), F.slice("all", cut(F.col("i")) + 1, cut(F.col("i") + 1) - cut(F.col("i"))).alias("words"))
    plain = plain.withColumn("n", F.size("words")).withColumn("width", F.least(F.lit(SHINGLE), F.col("n")))
    plain = plain.withColumn("ids", shingles(F.col("words"), F.col("width")))
    plain = checkpointed(plain.withColumn("item_fp", fingerprint(F.col("ids"))))
    count = float(max(1, plain.count()))
    held = plain.select("piece", F.explode(F.array_distinct("ids")).alias("id"))
    share = held.groupBy("id").agg(F.count("*").alias("df"))
    weighed = held.join(share, "id").groupBy("piece").agg(F.sort_array(F.collect_list(F.struct("id", (1 + F.log(F.lit(count) / F.col("df"))).alias("w")))).alias("own"))
    full = plain.join(weighed, "piece")
    full = full.withColumns({"set": F.transform("own", lambda s: s["id"]), "weights": F.transform("own", lambda s: s["w"]), "other": F.lit(1.0) + F.log(F.lit(count))})
    return checkpointed(full.withColumn("total", F.aggregate("weights", F.lit(0.0), lambda a, w: a + w)).drop("own"))


def anchors(ready: DataFrame, tokens: DataFrame) -> DataFrame:
    """(word, piece, n, width, set, rare): for each item's part, rare words that a similar window must hold.

    tokens: (word) of the corpus, one row per occurrence. A part's words are taken by falling
    rarity in the corpus until the shingles that hold one of them weigh over (1 - SIMILARITY)
    of the part. The shingles without such a word then weigh too little for the similarity, so
    a window that reaches it shares a shingle that holds one: no passage is lost by looking
    only around these words.
    """
    own = ready.select("piece", F.explode(F.array_distinct("words")).alias("word"))
    known = own.select("word").distinct()
    counts = tokens.join(_bounded(known, known.count(), MOST_WORDS), "word").groupBy("word").agg(F.count("*").alias("n"))
    ranked = own.join(counts, "word", "left").groupBy("piece").agg(F.sort_array(F.collect_list(F.struct(F.coalesce("n", F.lit(0)).alias("n"), "word"))).alias("ranked"))
    full = ready.join(ranked, "piece").withColumn("ranked", F.transform("ranked", lambda r: r["word"]))
    places = F.sequence(F.lit(1), F.size("ids"))
    # a shingle is touched from the place of its rarest word on; of equal shingles the first counts
    rarest = lambda i: F.array_min(F.transform(F.slice("words", i, F.col("width")), lambda w: F.array_position("ranked", w)))
    weight = lambda i: F.when(F.array_position("ids", F.element_at("ids", i)) == i, F.element_at("weights", F.array_position("set", F.element_at("ids", i)).cast("int"))).otherwise(0.0)
    touched = F.sort_array(F.transform(places, lambda i: F.struct(rarest(i).cast("int").alias("rank"), weight(i).alias("w"))))
    limit = (1 - SIMILARITY) * F.col("total") + 1e-9
    full = full.withColumn("touched", touched).withColumn("limit", limit)
    step = lambda s, t: F.when(s["sum"] > F.col("limit"), s).otherwise(F.struct((s["sum"] + t["w"]).alias("sum"), t["rank"].alias("rank")))
    enough = F.aggregate("touched", F.struct(F.lit(0.0).alias("sum"), F.lit(0).alias("rank")), step)["rank"]
    full = full.select("piece", "n", "width", "set", F.slice("ranked", F.lit(1), enough).alias("rare"))
    return full.select("*", F.explode("rare").alias("word"))


def _around(at: Column, width: Column | int, tokens, shift, total) -> Column:
    """Ids of the shingles that hold the word at a place; ``tokens`` start ``shift`` words into the text."""
    wide = F.lit(width) if isinstance(width, int) else width
    low, high = F.greatest(at - wide + 1, F.lit(0)), F.least(at, total - wide)
    ids = F.transform(F.sequence(low - shift, high - shift), lambda i: F.xxhash64(F.slice(tokens, i + 1, wide)))
    return F.when(low <= high, ids).otherwise(F.array().cast("array<bigint>"))


def _marked(docs: DataFrame, marks: DataFrame, most: int) -> DataFrame:
    """docs with ``places``: where a text holds a mark. Few marks are sets in the plan, many are joined."""
    names, ids = marks.select("word").distinct(), marks.select("width", F.explode("set").alias("id")).distinct()
    n_names = names.count()
    if n_names <= most and ids.count() <= most:
        named = [r.word for r in names.collect()]
        known: dict[int, list[int]] = {}
        for r in ids.collect():
            known.setdefault(r.width, []).append(r.id)

        def near(at: Column) -> Column:
            found = F.lit(False)
            for width, own in sorted(known.items()):
                found = found | F.exists(_around(at, width, F.col("words"), F.lit(0), F.size("words")), lambda h: h.isin(own))
            return found

        places = F.filter(F.transform("words", lambda w, i: F.when(w.isin(named), i)), lambda i: i.isNotNull())
        return docs.withColumn("places", F.filter(places, near))
    held = docs.select("doc_id", "tag", F.explode(F.array_distinct("words")).alias("word")).join(_bounded(names, n_names, MOST_WORDS), "word")
    held = held.groupBy(F.col("doc_id").alias("at_id"), F.col("tag").alias("at_tag")).agg(F.collect_set("word").alias("held"))
    some = docs.join(held, docs["doc_id"].eqNullSafe(held["at_id"]) & (docs["tag"] == held["at_tag"])).drop("at_id", "at_tag")
    return some.withColumn("places", F.filter(F.transform("words", lambda w, i: F.when(F.array_contains("held", w), i)), lambda i: i.isNotNull())).drop("held")


def windows(docs: DataFrame, marks: DataFrame, few: bool, most: int = MOST_LITERALS) -> DataFrame:
    """(doc_id, tag, n, start, ids, fp): every window of n words around a mark, with its fingerprint.

    docs: (doc_id, tag, words); marks: ``anchors``, sent to all tasks if ``few``. A document's
    word that is a mark counts if a shingle around it is the item's; then all windows of the
    item's size that hold the word are taken, or the whole document if that is shorter. Only
    the words around such a place, at most 2 * LONG, leave the document.
    """
    reach = marks.agg(F.max("n")).first()[0] or 1
    met = _marked(docs, marks, most).where(F.size("places") > 0)
    # places first, then their surroundings, so that no list of all surroundings is made
    met = met.select("doc_id", "tag", "words", "places", F.posexplode("places").alias("i", "at"))
    low, at = F.greatest(F.col("at") - reach + 1, F.lit(0)), F.col("at")
    before = F.when(F.col("i") > 0, F.try_element_at("places", F.col("i")))
    met = met.select("doc_id", "tag", F.size("words").alias("size"), "at", low.alias("low"), before.alias("before"), F.slice("words", low + 1, F.lit(2 * reach)).alias("part"), F.element_at("words", at + 1).alias("word"))
    joined = met.join(F.broadcast(marks) if few else marks, "word")
    shared = lambda place: F.arrays_overlap(_around(place, F.col("width"), F.col("part"), F.col("low"), F.col("size")), F.col("set"))
    joined = joined.where(shared(at))
    first = F.greatest(at - F.col("n") + 1, F.lit(0))
    last = F.least(at, F.greatest(F.col("size") - F.col("n"), F.lit(0)))
    joined = joined.withColumns({"last": last, "first": F.least(first, last)})
    # windows that hold the place before too are that one's, if it is a mark of the same part
    inside = F.col("before") - F.col("width") + 1 >= F.col("low")
    told = F.when(inside & F.array_contains("rare", F.try_element_at("part", F.col("before") - F.col("low") + 1)), shared(F.col("before")))
    joined = joined.withColumn("first", F.when(F.coalesce(told, F.lit(False)), F.greatest("first", F.col("before") + 1)).otherwise(F.col("first"))).where("first <= last").drop("rare")
    own = F.slice("part", F.col("first") - F.col("low") + 1, F.col("last") - F.col("first") + F.col("n"))
    apart = joined.select("doc_id", "tag", "n", "width", "first", "last", shingles(own, F.col("width")).alias("ids"))
    each = apart.select("doc_id", "tag", "n", "width", "first", "ids", F.explode(F.sequence("first", "last")).alias("start"))
    window = F.slice("ids", F.col("start") - F.col("first") + 1, F.col("n") - F.col("width") + 1)
    each = each.select("doc_id", "tag", "n", "start", window.alias("ids")).where(F.size("ids") > 0)
    return each.withColumn("fp", fingerprint(F.col("ids")))


def find_leaks(docs: DataFrame, benchmark: DataFrame, most_items: int = MOST_ITEMS, most_literals: int = MOST_LITERALS) -> DataFrame:
    """(doc_id, tag, item_id, start, length, similarity): the best window of each leaked item.

    A window of as many words as the item leaks it if their fingerprints differ in at most
    RADIUS bits and their weighted shingle similarity is at least SIMILARITY: the weight of
    common shingles over that of all (see ``items``). The multi-index has each block of an
    item's fingerprint with all its variants of up to two bits; a window asks with its 8 blocks,
    and so finds every fingerprint within the radius. An item of over LONG words leaks where
    one of its parts does. All items are looked for in one pass. start counts words; tag is a
    hash of the text that tells apart rows of one doc_id.

    Defined results: null and empty texts, and items without words, leak nothing; a null
    doc_id is kept as null, and so is a null item_id; an id with several texts leaks by any of
    them; equal rows give one result row; ties go to the smallest start; an empty benchmark
    gives no rows; other columns are ignored.
    """
    ready = items(benchmark)
    few = ready.count() <= most_items
    plain = docs.select(F.col("doc_id").cast("long").alias("doc_id"), F.xxhash64("text").alias("tag"), words(F.col("text")).alias("words"))
    marks = checkpointed(anchors(ready, plain.select(F.explode("words").alias("word"))))
    seen = windows(plain, marks, few, most_literals)
    sent = F.broadcast if few else (lambda df: df)
    facts = ready.select(F.col("n").alias("item_n"), "item_id", "piece", "set", "weights", "total", "other", "item_fp")
    flips = [f for f in range(256) if f.bit_count() <= _SLIPS]
    entries = F.transform(F.lit(flips), lambda f: F.array(*(F.struct(F.lit(b).alias("b"), block(F.col("item_fp"), b).bitwiseXOR(f).alias("value")) for b in range(BLOCKS))))
    index = facts.select("item_n", "piece", "item_fp", F.explode(F.flatten(entries)).alias("entry")).select("item_n", "piece", "item_fp", F.col("entry.b").alias("item_b"), F.col("entry.value").alias("item_value"))
    asked = seen.withColumn("entry", F.explode(F.array(*(F.struct(F.lit(b).alias("b"), block(F.col("fp"), b).alias("value")) for b in range(BLOCKS)))))
    met = asked.join(sent(index), (F.col("entry.b") == F.col("item_b")) & (F.col("entry.value") == F.col("item_value")) & (F.col("n") == F.col("item_n")))
    apart = F.col("fp").bitwiseXOR(F.col("item_fp"))
    # a pair that meets in several blocks counts in the first of them
    earlier = F.lit(False)
    for b in range(BLOCKS - 1):
        earlier = earlier | ((F.col("item_b") > b) & (F.bit_count(block(apart, b)) <= _SLIPS))
    met = met.where((F.bit_count(apart) <= RADIUS) & ~earlier).select("doc_id", "tag", "n", "start", "ids", "piece")
    met = met.join(sent(facts.select("piece", "item_id", "set", "weights", "total", "other")), "piece").withColumn("own", F.array_distinct("ids"))
    common = F.aggregate(F.zip_with("set", "weights", lambda h, w: F.when(F.array_contains("own", h), w).otherwise(0.0)), F.lit(0.0), lambda a, w: a + w)
    alone = F.size(F.array_except("own", "set"))
    judged = met.withColumn("similarity", common / (F.col("total") + alone * F.col("other"))).where(F.col("similarity") >= SIMILARITY - 1e-9)
    best = judged.groupBy("doc_id", "tag", "item_id").agg(F.max_by(F.struct("start", "n", "similarity"), F.struct(F.round("similarity", 6), -F.col("start"))).alias("best"))
    return best.select("doc_id", "tag", "item_id", F.col("best.start").cast("long").alias("start"), F.col("best.n").cast("long").alias("length"), F.round("best.similarity", 6).alias("similarity"))


def without_leaks(docs: DataFrame, benchmark: DataFrame, most_ids: int = 1_000_000) -> DataFrame:
    """The rows without any leaked item, all columns unchanged; odd rows as in ``find_leaks``.

    Up to ``most_ids`` keys of leaking rows (16 bytes each) are sent to all tasks; more are
    joined by shuffle.
    """
    gone = checkpointed(find_leaks(docs, benchmark).select(F.col("doc_id").alias("__id"), F.col("tag").alias("__tag")).distinct())
    same = docs["doc_id"].cast("long").eqNullSafe(gone["__id"]) & (F.xxhash64(docs["text"]) == gone["__tag"])
    return docs.join(_bounded(gone, gone.count(), most_ids), same, "left_anti")
