"""Removal of lines that many sites share; DataFrame functions only."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from segdedup.llm.common import checkpointed

#: A line on so many distinct sites is boilerplate.
SITES = 10
#: Shorter lines (in code points, without outer blanks) are never judged: they repeat by chance.
LEAST_CHARS = 8
#: Outer blanks.
BLANKS = " \t\r"
#: Estimates within this part of the threshold are replaced by exact counts.
BAND = 0.2
#: Registers of a line's sketch: 2 ** this, a standard error of about 3 %.
LG_REGISTERS = 10
#: Keys near the threshold (8 bytes each) up to which they are sent to all tasks; more are joined by shuffle.
MOST_UNSURE = 200_000
#: Up to so many keys are put into the plan as a set (8 bytes each); more are joined.
MOST_LITERALS = 10_000


def line_key(line: Column) -> Column:
    """Null for a line that is not judged, else a hash of it without outer blanks."""
    bare = F.trim(line, F.lit(BLANKS))
    return F.when(F.length(bare) >= LEAST_CHARS, F.xxhash64(bare))


def _lines(docs: DataFrame, text: str) -> Column:
    return F.split(F.col(text), "\n", -1)


def shared_lines(docs: DataFrame, text: str = "text", site: str = "source", sites: int = SITES, band: float = BAND) -> DataFrame:
    """(line_key, sites): keys of the lines on at least ``sites`` distinct sites.

    A sketch of the sites is built per line and task and the sketches are merged, so a line
    that all rows share sends one sketch per task. Lines whose estimate is near the threshold
    are counted exactly, by the distinct pairs of line and site. A null site is a site.
    """
    lines = docs.select(F.coalesce(F.col(site).cast("string"), F.lit("")).alias("site"), F.explode(_lines(docs, text)).alias("line")).select("site", line_key(F.col("line")).alias("line_key")).where("line_key is not null")
    spread = lines.groupBy("line_key").agg(F.hll_sketch_estimate(F.hll_sketch_agg("site", LG_REGISTERS)).alias("sites"))
    spread = checkpointed(spread.where(F.col("sites") >= sites * (1 - band)))
    near = F.col("sites") <= sites * (1 + band)
    sure = spread.where(~near)
    unsure = spread.where(near).select("line_key")
    few = unsure.count()
    if few == 0:
        return sure
    unsure = F.broadcast(unsure) if few <= MOST_UNSURE else unsure
    exact = lines.join(unsure, "line_key", "left_semi").distinct().groupBy("line_key").agg(F.count("*").alias("sites"))
    return sure.unionByName(exact.where(F.col("sites") >= sites))


def without_shared_lines(docs: DataFrame, text: str = "text", site: str = "source", sites: int = SITES, band: float = BAND, most_literals: int = MOST_LITERALS) -> DataFrame:
    """All rows and columns, ``text`` without boilerplate lines, and two counts.

    Added: ``n_lines`` and ``n_lines_removed`` (columns of these names are replaced). A text
    without such lines stays as it is, to the character. Up to ``most_literals`` keys become a
    set in the plan and no text is shuffled; beyond that each document's own keys are joined
    with them, and documents with their list of removed keys.

    Lines of at least ``LEAST_CHARS`` code points between outer blanks are judged, in any script.

    Defined results: null text stays null with 0 lines; an empty text has one empty line; a
    text all of whose lines go becomes empty; repeated rows are treated alike.
    """
    shared = checkpointed(shared_lines(docs, text, site, sites, band).select("line_key"))
    known = [r.line_key for r in shared.limit(most_literals + 1).collect()]
    lines = _lines(docs, text)
    if len(known) <= most_literals:
        kept = F.filter(lines, lambda line: ~F.coalesce(line_key(line).isin(known), F.lit(False))) if known else lines
        marked = docs.withColumn("__kept", kept)
    else:
        marks = [F.xxhash64(F.col(text)).alias("__mark"), F.crc32(F.col(text).cast("binary")).alias("__mark2")]
        keys = docs.select(*marks, F.explode(F.array_distinct(F.transform(lines, line_key))).alias("line_key"))
        own = keys.where("line_key is not null").distinct().join(shared, "line_key").groupBy("__mark", "__mark2").agg(F.collect_list("line_key").alias("__own"))
        joined = docs.withColumns({"__mark": marks[0], "__mark2": marks[1]}).join(own, ["__mark", "__mark2"], "left")
        kept = F.filter(lines, lambda line: ~F.coalesce(F.array_contains("__own", line_key(line)), F.lit(False)))
        marked = joined.withColumn("__kept", kept).drop("__mark", "__mark2", "__own")
    n, left = F.coalesce(F.size(lines), F.lit(0)), F.coalesce(F.size("__kept"), F.lit(0))
    n, left = F.greatest(n, F.lit(0)), F.greatest(left, F.lit(0))
    counted = marked.withColumns({"n_lines": n.cast("long"), "n_lines_removed": (n - left).cast("long")})
    clean = F.when(F.col("n_lines_removed") > 0, F.array_join("__kept", "\n")).otherwise(F.col(text))
    return counted.withColumn(text, clean).drop("__kept")
