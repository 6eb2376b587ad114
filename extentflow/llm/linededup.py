"""Removal of repeated runs of lines, by a suffix array over line-id sequences, in DataFrame operations only.

Lines are ordered by two hashes of their text, and suffixes (the lines from a place to its text's end) by their lines in turn. The suffix array comes by
prefix doubling, sorted anew in each round: the pairs of ranks of m lines here and of m lines further on are dealt out by range and sorted, and a pair's
number in that order is the rank of the 2m lines. Places whose run of 2m lines stands nowhere else have no neighbour with that much in common and leave, so
the rounds end with the longest repeated run and work on repeated lines alone. Places in the order of their ranks are the suffix array to a depth of that many lines, and places
of one rank are neighbours there: an interval of suffixes with a common prefix of that length. For a length n between two powers the interval of a common
prefix of n lines are the places whose ranks of the lower power agree at the first and at the last lines of the n.

A run is worth removing from ``min_words`` words on. For each place the shortest such run that starts there, and the
shortest that ends there, have their interval looked up; all lines of a run whose interval has an earlier place are deleted. The union of these is what the
maximal repeated runs cover, since a run of so many words is covered by its shortest parts of as many from the left and from the right. The first copy stays.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from .common import discard, scratch

MIN_WORDS = 50
SPACES = r"[\x20\x09-\x0D]+"
NO_ID = -(1 << 63)


def _key(text: str) -> list[Column]:
    """A document's identity: its id (a null one sorts first) and a hash of its text."""
    return [F.coalesce(F.col("doc_id").cast("long"), F.lit(NO_ID)).alias("doc"), F.xxhash64(text).alias("th")]


def lines_of(docs: DataFrame) -> DataFrame:
    """(doc, th, at, words, h1, h2): one row for each line; two independent 64-bit hashes stand for its text."""
    lines = docs.where("text is not null").select(*_key("text"), F.posexplode(F.split("text", "\n")).alias("at", "line"))
    words = F.size(F.filter(F.split("line", SPACES), lambda w: w != ""))
    return lines.select("doc", "th", "at", words.alias("words"), F.xxhash64("line").alias("h1"), F.xxhash64(F.lit(1), "line").alias("h2"))


PLACE = ["doc", "th", "at"]


def _ranked(rows: DataFrame, by: list[str], name: str) -> tuple[DataFrame, DataFrame]:
    """Rows of a run that stands at two places or more, with ``rank``, the run's number in the order of ``by``; and the table of the numbers.

    Numbers have gaps between the ranges. They are written, so that a lost task can't number anew, and so that the join below may split the places of a
    line that is everywhere.
    """
    place = F.struct(*PLACE)
    again = rows.groupBy(*by).agg(F.min(place).alias("first"), F.max(place).alias("latest")).where("first < latest").select(*by)
    order = scratch(again.repartitionByRange(*by).sortWithinPartitions(*by).withColumn("rank", F.monotonically_increasing_id()), f"order{name}")
    return rows.join(order, by), order


def rank_rounds(lines: DataFrame) -> list[DataFrame]:
    """Ranks by level: table k has (doc, th, at, rank) for each place whose 2**k lines occur again; table 0 has words too. Smaller ranks are smaller suffixes."""
    ranked, order = _ranked(lines, ["h1", "h2"], "0")
    rounds = [scratch(ranked.select(*PLACE, "words", "rank").dropDuplicates(PLACE), "rank0")]
    discard(order)
    step = 1
    while True:
        here = rounds[-1].select(*PLACE, F.col("rank").alias("a"))
        there = rounds[-1].select("doc", "th", (F.col("at") - step).alias("at"), F.col("rank").alias("b"))
        pairs = scratch(here.join(there, PLACE), f"pairs{len(rounds)}")
        ranked, order = _ranked(pairs, ["a", "b"], str(len(rounds)))
        following = scratch(ranked.select(*PLACE, "rank"), f"rank{len(rounds)}")
        discard(order, pairs)
        if following.isEmpty():
            return rounds
        rounds.append(following)
        step *= 2


def runs(base: DataFrame, min_words: int) -> DataFrame:
    """(doc, th, first, last) of the shortest runs of ``min_words`` words that start or end at each repeated line.

    Only stretches of repeated lines without a gap can hold one, so sums run inside these stretches. ``upto`` and ``before`` (words
    to a line's end and to its start) never fall from line to line, so the first line that reaches a sum, or the last that is
    below it, comes from a running minimum or maximum over lines and looked-up sums in one order.
    """
    stretch = base.select(*PLACE, "words", (F.col("at") - F.row_number().over(Window.partitionBy("doc", "th").orderBy("at"))).alias("stretch"))
    inside = Window.partitionBy("doc", "th", "stretch")
    summed = stretch.withColumn("upto", F.sum("words").over(inside.orderBy("at"))).withColumn("before", F.col("upto") - F.col("words"))
    none = F.lit(None).cast("int")
    marks = summed.select("doc", "th", "stretch", F.col("at").alias("start"), none.alias("stop"), (F.col("before") + min_words).alias("sum")).union(summed.select("doc", "th", "stretch", none, "at", "upto"))
    falling = inside.orderBy(F.col("sum").desc()).rangeBetween(Window.unboundedPreceding, Window.currentRow)
    forward = marks.select("doc", "th", F.col("start").alias("first"), F.min("stop").over(falling).alias("last"))
    marks = summed.select("doc", "th", "stretch", F.col("at").alias("stop"), none.alias("start"), (F.col("upto") - min_words).alias("sum")).union(summed.select("doc", "th", "stretch", none, "at", "before"))
    rising = inside.orderBy("sum").rangeBetween(Window.unboundedPreceding, Window.currentRow)
    backward = marks.select("doc", "th", F.max("start").over(rising).alias("first"), F.col("stop").alias("last"))
    return forward.union(backward).where("first <= last").distinct()


def later_copies(docs: DataFrame, min_words: int = MIN_WORDS) -> DataFrame:
    """(doc, th, at): the lines to delete."""
    lines = scratch(lines_of(docs), "lines")
    rounds = rank_rounds(lines)
    discard(lines)
    wanted = scratch(runs(rounds[0], min_words).withColumn("n", F.col("last") - F.col("first") + 1), "runs")
    found = None
    for k, ranks in enumerate(rounds):
        span = 1 << k
        here = wanted.where((F.col("n") >= span) & (F.col("n") < 2 * span)).withColumn("at", F.col("first"))
        left = here.join(ranks.select(*PLACE, F.col("rank").alias("a")), PLACE).withColumn("at", F.col("last") - span + 1)
        both = left.join(ranks.select(*PLACE, F.col("rank").alias("b")), PLACE).drop("at")
        found = both if found is None else found.union(both)
    found = scratch(found, "found")
    discard(wanted, *rounds)
    start = F.struct("doc", "th", "first")
    origin = scratch(found.groupBy("n", "a", "b").agg(F.min(start).alias("origin"), F.max(start).alias("latest")).where("origin < latest").drop("latest"), "origin")
    copies = found.join(origin, ["n", "a", "b"]).where(F.col("origin") < start)
    return copies.select("doc", "th", F.explode(F.sequence("first", "last")).alias("at")).distinct()


def dedup_lines(docs: DataFrame, min_words: int = MIN_WORDS) -> DataFrame:
    """``docs`` with n_removed, and ``text`` without the lines that are later copies of a run of at least ``min_words`` words.

    Places are ordered by doc_id (null first), hash of the text, line number. Rows that repeat both id and text are one document and
    get the same result; rows with the same id and other texts are told apart by the hash. A null text stays null and an empty one
    empty; a text all of whose lines go becomes empty. Runs may overlap themselves. Extra columns pass; one named n_removed is replaced.
    """
    columns = [c for c in docs.columns if c != "n_removed"]
    gone = later_copies(docs.select("doc_id", "text"), min_words).groupBy("doc", "th").agg(F.collect_list("at").alias("gone"))
    rows = docs.select(F.struct(*columns).alias("row"), *_key("text"))
    joined = rows.join(gone, ["doc", "th"], "left").select("row", "gone", F.when(F.col("gone").isNotNull(), F.split("row.text", "\n")).alias("lines"))
    left = F.array_except(F.sequence(F.lit(0), F.size("lines") - 1), F.col("gone"))
    text = F.when(F.col("gone").isNull(), F.col("row.text")).otherwise(F.array_join(F.transform(left, lambda i: F.get("lines", i)), "\n"))
    return joined.select(*[text.alias("text") if c == "text" else F.col(f"row.`{c}`").alias(c) for c in columns], F.when(F.col("gone").isNull(), 0).otherwise(F.size("gone")).cast("long").alias("n_removed"))


ORACLE_SQL = rf"""
    WITH docs AS (
        SELECT *, string_split(text, chr(10)) AS lines FROM documents
    ), spread AS (
        SELECT doc_id, lines, unnest(generate_series(0, len(lines) - 1)) AS pos FROM docs WHERE text IS NOT NULL
    ), counted AS (
        SELECT doc_id, pos, len(list_filter(regexp_split_to_array(lines[pos + 1], '[ \t\n\v\f\r]+'), lambda x: x <> '')) AS words FROM spread
    ), summed AS (
        SELECT doc_id, pos, words, sum(words) OVER (PARTITION BY doc_id ORDER BY pos) AS upto FROM counted
    ), l AS (
        SELECT *, upto - words AS before FROM summed
    ), runs AS (
        SELECT a.doc_id, a.pos AS first, b.pos AS last FROM l a JOIN l b ON a.doc_id = b.doc_id AND b.pos >= a.pos AND b.before < a.before + {MIN_WORDS} AND b.upto >= a.before + {MIN_WORDS}
        UNION
        SELECT e.doc_id, s.pos, e.pos FROM l e JOIN l s ON e.doc_id = s.doc_id AND s.pos <= e.pos AND s.before <= e.upto - {MIN_WORDS} AND s.upto > e.upto - {MIN_WORDS}
    ), texts AS (
        SELECT r.doc_id, first, last, array_to_string(lines[first + 1:last + 1], chr(10)) AS t FROM runs r JOIN docs d ON r.doc_id = d.doc_id
    ), copies AS (
        SELECT doc_id, first, last, row_number() OVER (PARTITION BY t ORDER BY doc_id, first) AS nth FROM texts
    ), gone AS (
        SELECT doc_id, list(DISTINCT pos) AS ats FROM (SELECT doc_id, unnest(generate_series(first, last)) AS pos FROM copies WHERE nth > 1) GROUP BY doc_id
    )
    SELECT d.doc_id, CASE WHEN g.ats IS NULL THEN text ELSE coalesce(array_to_string(list_transform(list_filter(generate_series(0, len(lines) - 1), lambda i: NOT list_contains(g.ats, i)), lambda i: lines[i + 1]), chr(10)), '') END AS text,
           lang, source, n_chars, CAST(coalesce(len(g.ats), 0) AS BIGINT) AS n_removed
    FROM docs d LEFT JOIN gone g ON d.doc_id = g.doc_id
"""
