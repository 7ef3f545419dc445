"""Mixing sources to target weights, in DataFrame functions only.

Every document gets a key that its id's hash fixes. Within a source the documents stand in key order, and the mix takes
whole rounds over the source (epochs) and then, from the start of that order, what is left of the source's target; the
document at the cut gives only the words up to it. Reruns agree because keys depend on nothing but ids; documents without
an id stand behind the others of their source, in the order of their texts' hashes.

A running sum over a whole source would put it all into one task. Keys are spread evenly over 64 bits, so each source is
ranged into slices of equal key width instead; slice totals are summed first (small), then each slice sums its own rows.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from .shared import cut, fresh

#: Rows that one slice of a source should hold.
SLICE_ROWS = 4096


def word_count(text: Column) -> Column:
    """Number of stretches without white space (0x20, 0x09 to 0x0D); 0 for null."""
    return F.coalesce(F.regexp_count(text, F.lit("[^\\x20\\x09-\\x0D]+")), F.lit(0)).cast("long")


def _text_key(doc_id: Column, text: Column) -> Column:
    """What tells rows without an id apart; null for those with one."""
    return F.when(doc_id.isNull(), F.md5(F.coalesce(text, F.lit("")).cast("binary")))


def _named(source: Column) -> Column:
    """A source's key for equi-joins, distinct for null."""
    return F.coalesce(F.concat(F.lit("="), source), F.lit("-"))


def source_targets(totals: DataFrame, weights: tuple[float, ...], share: float, most: float) -> DataFrame:
    """Targets of sources from (source, source_size, n): water filling of share * sum by weight under most * source_size.

    Weights repeat over the sources in code-point order, null last. Stopping sources at their limit and sharing the rest
    anew ends where the level L solves sum(min(limit, weight * L)) = budget; sources fill up in the order of
    limit / weight, so L follows from running sums. totals has one row a source.
    """
    order = Window.orderBy(F.col("source").isNull(), F.col("source"))
    everything = Window.partitionBy()
    fill_order = Window.orderBy("full_at", F.col("source").isNull(), "source")
    ratio = fill_order.rowsBetween(Window.unboundedPreceding, -1)
    place = (F.row_number().over(order) - 1) % len(weights)
    weight = F.element_at(F.array(*[F.lit(float(w)) for w in weights]), (place + 1).cast("int"))
    t = (
        totals.withColumn("slices", F.greatest(F.lit(1), F.ceil(F.col("n") / SLICE_ROWS)).cast("long"))
        .withColumn("weight", weight)
        .withColumn("limit", F.col("source_size") * F.lit(float(most)))
        .withColumn("full_at", F.col("limit") / F.col("weight"))
        .withColumn("budget", F.sum("source_size").over(everything) * F.lit(float(share)))
        .withColumn("filled", F.coalesce(F.sum("limit").over(ratio), F.lit(0.0)))
        .withColumn("spent_weight", F.coalesce(F.sum("weight").over(ratio), F.lit(0.0)))
        .withColumn("open_weight", F.sum("weight").over(everything) - F.col("spent_weight"))
        .withColumn("level_here", (F.col("budget") - F.col("filled")) / F.col("open_weight"))
        # the level is the first at which the next source would not be full
        .withColumn("nth", F.row_number().over(fill_order))
        .withColumn("level", F.min(F.when(F.col("level_here") <= F.col("full_at"), F.struct("nth", "level_here"))).over(everything)["level_here"])
    )
    target = F.when(F.col("level").isNull(), F.col("limit")).otherwise(F.least("limit", F.col("weight") * F.col("level")))
    return t.select("source", "source_size", "slices", target.alias("target"))


def mix(docs: DataFrame, weights: tuple[float, ...] = (3, 1, 2), share: float = 1.5, most: float = 2.0) -> DataFrame:
    """One row per document: doc_id, text_key, source, size, source_size, target, taken.

    Null text has size 0; null source is a source of its own, the last. Rows that repeat an id are rows of their own
    (their order among each other follows size), and so are rows without an id: text_key, a hash of the text, tells these
    apart and is null for all others. An empty table gives no rows. Other columns are ignored.
    """
    sizes = docs.select("doc_id", _text_key(F.col("doc_id"), F.col("text")).alias("text_key"), "source", word_count(F.col("text")).alias("size"))
    # rows alike in all of these are one row until the end: however many there are, no slice grows by them
    base = cut(sizes.groupBy("doc_id", "text_key", "source", "size").agg(F.count("*").alias("copies")), "mix-sizes")
    words = F.col("size") * F.col("copies")
    by_source = base.groupBy("source").agg(F.sum(words).cast("long").alias("source_size"), F.count("*").alias("n"))
    targets = source_targets(by_source, weights, share, most)
    # one row a source; Spark broadcasts it only if the written table's size allows
    facts = cut(targets.select(_named(F.col("source")).alias("s"), "source_size", "target", "slices"), "mix-targets")

    behind = F.when(F.col("doc_id").isNull(), F.col("slices")).otherwise(F.lit(0))
    keyed = (
        base.withColumn("s", _named(F.col("source")))
        .join(facts, "s")
        .withColumn("key", F.coalesce(F.md5(F.col("doc_id").cast("string")), F.col("text_key")))
        # 32 leading bits of the key times the number of slices, shifted down: slices of equal width, in key order
        .withColumn("slice", behind + F.shiftright(F.conv(F.substring("key", 1, 8), 16, 10).cast("long") * F.col("slices"), 32))
    )
    sums = keyed.groupBy("s", "slice").agg(F.sum(words).alias("slice_size"))
    upto = Window.partitionBy("s").orderBy("slice").rowsBetween(Window.unboundedPreceding, -1)
    begins = sums.select("s", "slice", F.coalesce(F.sum("slice_size").over(upto), F.lit(0)).alias("slice_begin"))
    inside = Window.partitionBy("s", "slice").orderBy("key", "doc_id", "size").rowsBetween(Window.unboundedPreceding, -1)
    placed = keyed.withColumn("in_slice", F.coalesce(F.sum(words).over(inside), F.lit(0))).join(begins, ["s", "slice"])
    # every copy again, in two steps so that no list is long
    hundreds = placed.withColumn("hundred", F.explode(F.sequence(F.lit(0).cast("long"), F.floor((F.col("copies") - 1) / 100))))
    last = F.least(F.col("copies") - 1, F.col("hundred") * 100 + 99)
    every = hundreds.withColumn("nth", F.explode(F.sequence(F.col("hundred") * 100, last)))
    goal = F.floor("target")
    rounds = F.when(F.col("source_size") > 0, F.floor(goal / F.col("source_size"))).otherwise(F.lit(0)).cast("long")
    rest = goal - rounds * F.col("source_size")
    begin = F.col("slice_begin") + F.col("in_slice") + F.col("nth") * F.col("size")
    part = F.greatest(F.lit(0), F.least(F.col("size"), rest - begin))
    return every.select(
        "doc_id", "text_key", "source", "size", "source_size", "target", (rounds * F.col("size") + part).cast("long").alias("taken")
    )


def apply_mix(docs: DataFrame, decisions: DataFrame) -> DataFrame:
    """The mixed corpus: every document as often as its words were taken, the last time only as many words as are left.

    Columns are those of docs; n_chars, if there, follows the text. Rows of a source that repeat an id pair up with their
    decisions in the order of their sizes; rows without an id pair up by source and text.
    """
    # told apart by two columns without nulls; the numbering and the join then deal rows out alike
    who = lambda key: (F.coalesce(F.concat(F.lit("="), F.col("doc_id").cast("string")), F.concat(F.lit("-"), key)), _named(F.col("source")))
    i, source, size, n, w, taken, piece = fresh(docs, "id", "source", "size", "nth", "decisions", "taken", "piece")
    w_id, w_source = who(F.col("text_key"))
    # a list for each, almost always of one
    lists = decisions.where("size > 0").groupBy(w_id.alias(i), w_source.alias(source)).agg(F.sort_array(F.collect_list(F.struct("size", "taken"))).alias(w))
    nth = F.row_number().over(Window.partitionBy(i, source).orderBy(size))
    w_id, w_source = who(_text_key(F.col("doc_id"), F.col("text")))
    numbered = docs.withColumns({size: word_count(F.col("text")), i: w_id, source: w_source}).where(F.col(size) > 0).withColumn(n, nth)
    both = numbered.join(lists, [i, source]).withColumn(taken, F.element_at(w, F.col(n))["taken"])
    full = F.when(F.col(size) > 0, F.floor(F.col(taken) / F.col(size))).otherwise(F.lit(0)).cast("int")
    rest = (F.col(taken) - full * F.col(size)).cast("int")
    pieces = F.explode(F.sequence(F.lit(0), full + F.when(rest > 0, 0).otherwise(-1)))
    cut_text = head_words(F.col("text"), rest)
    out = both.where(F.col(taken) > 0).withColumn(piece, pieces).withColumn("text", F.when(F.col(piece) < full, F.col("text")).otherwise(cut_text))
    if "n_chars" in docs.columns:
        out = out.withColumn("n_chars", F.length("text").cast(docs.schema["n_chars"].dataType))
    return out.select(*docs.columns)


def head_words(text: Column, n: Column) -> Column:
    """The first n words of a text, joined by blanks."""
    return F.array_join(F.slice(F.regexp_extract_all(text, F.lit("([^\\x20\\x09-\\x0D]+)"), F.lit(1)), F.lit(1), n), " ")


SQL = r"""
WITH sized AS (
  SELECT doc_id, source, coalesce(len(regexp_extract_all(text, '[^\x20\x09-\x0D]+')), 0)::BIGINT AS size FROM documents),
totals AS (SELECT source, sum(size)::BIGINT AS source_size FROM sized GROUP BY source),
weighed AS (
  SELECT *, [3.0, 1.0, 2.0][1 + ((row_number() OVER (ORDER BY source IS NULL, source) - 1) % 3)::INT]::DOUBLE AS weight,
         2.0::DOUBLE * source_size AS most, 1.5::DOUBLE * sum(source_size) OVER () AS budget FROM totals),
filled AS (
  SELECT *, most / weight AS full_at,
         coalesce(sum(most) OVER w, 0.0) AS spent, sum(weight) OVER () - coalesce(sum(weight) OVER w, 0.0) AS open_weight,
         row_number() OVER (ORDER BY most / weight, source IS NULL, source) AS nth
  FROM weighed WINDOW w AS (ORDER BY most / weight, source IS NULL, source ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING)),
levels AS (SELECT *, (budget - spent) / open_weight AS here FROM filled),
level AS (SELECT arg_min(here, nth) FILTER (here <= full_at) AS lvl FROM levels)
SELECT doc_id, size, source_size, target,
       (CASE WHEN source_size > 0 THEN floor(target)::BIGINT // source_size ELSE 0 END * size
        + greatest(0, least(size, (CASE WHEN source_size > 0 THEN floor(target)::BIGINT % source_size ELSE 0 END) - before)))::BIGINT AS taken
FROM (
  SELECT s.doc_id, s.size, l.source_size,
         CASE WHEN lvl IS NULL THEN most ELSE least(most, weight * lvl) END::DOUBLE AS target,
         coalesce(sum(s.size) OVER (PARTITION BY s.source ORDER BY md5(s.doc_id::VARCHAR), s.doc_id
                  ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING), 0)::BIGINT AS before
  FROM sized s JOIN levels l ON s.source IS NOT DISTINCT FROM l.source CROSS JOIN level)
"""
