"""Maximal repeated runs of lines, by a suffix array over line ids.

The corpus is one sequence of line ids, document after document. Prefix doubling gives every suffix a rank for its
first 1, 2, 3, 6, 12, ... lines: suffixes that share a prefix share a rank, and ranks are in lexicographic order of line
ids, so those of one rank are a longest-common-prefix interval of the suffix array. Only suffixes in intervals of two or
more stay, so text that occurs once leaves after the first round, and rounds go on until no interval is left. An
interval's smallest position, in order of doc_id and line, is the first copy; every other suffix of it begins a later copy.
For each suffix the deepest interval in which it is a later copy counts, and consecutive suffixes with consecutive first
copies chain up to the maximal repeated runs. A line goes when it lies in a later copy of a run of `min_lines` lines or
more, or of one line of `min_words` words. Windows of a level reach at least half of the run that begins there, and the
suffixes after it hold the rest, so the runs are covered to their last line.

Ranks are found from counts: distinct pairs of ranks are aggregated first, summed in ranges and then within a range, so
that neither a line that fills a third of the corpus nor one that is followed by many others meets in one task. What is
grouped by document is bounded by one document's lines. Counts and ranks grow with the corpus, so their joins merge and
never broadcast. All of it is DataFrame code; line ids are 128 bits of two seeded
hashes.

Defined cases: null text has no lines and stays null; an empty text is one empty line; blank lines are lines of no
words; rows equal in doc_id and text are one document and get one result; a null doc_id sorts first; empty tables give
empty results; extra columns of any name are kept by `deduplicated` and not read by the others.
"""

from __future__ import annotations

from collections.abc import Iterator
from functools import reduce

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from ontomerge.llm.common import packed, stored, text_key, unpacked

#: Ranges in which sums are made before they are made within a range.
RANGE_BITS = 12
POSITION = ["doc_id", "row_key", "line"]


DOCUMENT = ["row_key", "doc_id"]


def word_count(line: Column) -> Column:
    """Pieces between single blanks that hold something, by lengths alone where no two blanks meet."""
    trimmed = F.trim(line)
    few = F.length(trimmed) - F.length(F.replace(trimmed, F.lit(" "))) + 1
    many = F.size(F.split(trimmed, " +"))
    return F.when(trimmed == "", 0).when(F.instr(trimmed, "  ") == 0, few).otherwise(many).cast("bigint")


def lines_of(docs: DataFrame) -> DataFrame:
    """(doc_id, row_key, line, x, y, words): every line of every text with its id (x, y)."""
    cut = docs.where("text is not null").select("doc_id", text_key().alias("row_key"), F.split("text", "\n", -1).alias("lines"))
    cut = cut.select("doc_id", "row_key", F.posexplode("lines").alias("line", "content"))
    return cut.select("doc_id", "row_key", "line", F.xxhash64("content").alias("x"), F.xxhash64(F.lit(7), "content").alias("y"), word_count(F.col("content")).alias("words"))


def _summed_before(counts: DataFrame, outer: list[str], bucket: Column, inner: list[str]) -> DataFrame:
    """`counts` with `before`: the sum of n over smaller rows of the same `outer` group, by buckets and then within."""
    cut = counts.withColumn("bucket", bucket)
    sums = cut.groupBy(*outer, "bucket").agg(F.sum("n").alias("n"))
    over = Window.partitionBy(*outer).orderBy("bucket").rowsBetween(Window.unboundedPreceding, -1)
    starts = sums.select(*outer, "bucket", F.coalesce(F.sum("n").over(over), F.lit(0)).alias("start"))
    within = Window.partitionBy(*outer, "bucket").orderBy(*inner).rowsBetween(Window.unboundedPreceding, -1)
    return cut.withColumn("part", F.coalesce(F.sum("n").over(within), F.lit(0))).join(starts.hint("merge"), [*outer, "bucket"]).withColumn("before", F.col("start") + F.col("part")).drop("bucket", "part", "start")


def first_ranks(lines: DataFrame) -> DataFrame:
    """Suffixes whose first line occurs at least twice, with its rank: the number of such suffixes with a smaller line id."""
    repeated = stored(lines.groupBy("x", "y").agg(F.count("*").alias("n")).where("n > 1"), "repeated")
    ranked = _summed_before(repeated, [], F.shiftright("x", 64 - RANGE_BITS), ["x", "y"])
    ranked = stored(ranked.select("x", "y", F.col("before").alias("rank")), "ranks")
    held = lines.join(ranked.hint("merge"), ["x", "y"]).select(*POSITION, "words", "rank")
    return stored(held.dropDuplicates(POSITION), "suffixes")


def longer(ranks: DataFrame, by: int) -> DataFrame | None:
    """Ranks for prefixes that are `by` lines longer, of those suffixes that still share theirs with another one, and the
    first of the suffixes that share it; nothing where none does.

    `by` may be up to the present prefix's length: the two windows may overlap. The rank within an interval is the
    number of its suffixes whose rank `by` lines on is smaller.
    """
    on = Window.partitionBy(*DOCUMENT).orderBy("line").rangeBetween(by, by)
    pairs = stored(ranks.select(*POSITION, "rank", F.first("rank").over(on).alias("next")).where("next is not null"), "pairs")
    counts = stored(pairs.groupBy("rank", "next").agg(F.count("*").alias("n"), F.min(F.struct(*POSITION)).alias("first")).where("n > 1"), "counts")
    span = counts.agg(F.max("next")).first()[0]
    if span is None:
        return None
    width = (int(span) >> RANGE_BITS) + 1
    named = stored(_summed_before(counts, ["rank"], F.expr(f"next div {width}"), ["next"]).select("rank", "next", "first", (F.col("rank") + F.col("before")).alias("new")), "ranks")
    return stored(pairs.join(named.hint("merge"), ["rank", "next"]).select(*POSITION, F.col("new").alias("rank"), "first"), "suffixes")


def depths(min_lines: int) -> Iterator[int]:
    """Prefix lengths that are gone through: doubled up to `min_lines`, and on from there."""
    length = 1
    while True:
        yield length
        length = min(2 * length, min_lines) if length < min_lines else 2 * length


def suffix_array(lines: DataFrame, min_lines: int = 1) -> Iterator[tuple[int, DataFrame]]:
    """(length, ranks) for each prefix length, until no two suffixes share a longer prefix. Ranks hold the suffixes whose
    prefix of that length is repeated, and, from the second length on, the first suffix with the same."""
    ranks: DataFrame | None = first_ranks(lines)
    reached = 1
    for length in depths(min_lines):
        if length > reached:
            ranks, reached = longer(ranks, length - reached), length
        if ranks is None:
            return
        yield length, ranks


def copies(docs: DataFrame, min_lines: int = 3, min_words: int = 8) -> DataFrame:
    """(doc_id, row_key, line, lines, source): for every suffix that begins a later copy, the longest window known to be
    one, and the position of its first copy."""
    found = []
    for length, ranks in suffix_array(lines_of(docs), min_lines):
        if length == 1:
            wanted = ranks if min_lines == 1 else ranks.where(F.col("words") >= min_words)
            first = stored(wanted.groupBy("rank").agg(F.min(F.struct(*POSITION)).alias("first")), "first")
            ranks = wanted.join(first.hint("merge"), "rank")
        elif length < min_lines:
            continue
        found.append(ranks.where(F.struct(*POSITION) > F.col("first")).select(*POSITION, F.lit(length).alias("lines"), F.col("first").alias("source")))
    together = reduce(DataFrame.unionByName, found).repartition(*DOCUMENT)
    return together.groupBy(*DOCUMENT, "line").agg(F.max(F.struct("lines", "source")).alias("m")).select(*POSITION, "m.lines", "m.source")


def runs(docs: DataFrame, min_lines: int = 3, min_words: int = 8) -> DataFrame:
    """The maximal later copies: (doc_id, row_key, first, last, source_id, source_key, source_first), ends included.

    Later copies that begin on consecutive lines, with first copies on consecutive lines, are one run.
    """
    c = copies(docs, min_lines, min_words).select(*POSITION, "lines", F.col("source.doc_id").alias("source_id"), F.col("source.row_key").alias("source_key"), F.col("source.line").alias("source_line"))
    chain = [*DOCUMENT, "source_key", "source_id", "shift"]
    c = c.withColumn("shift", F.col("line") - F.col("source_line"))
    c = c.withColumn("chain", F.col("line") - F.row_number().over(Window.partitionBy(*chain).orderBy("line")))
    ends = c.groupBy(*chain, "chain").agg(F.min("line").alias("first"), F.max(F.col("line") + F.col("lines") - 1).alias("last"))
    return ends.select("doc_id", "row_key", "first", "last", "source_id", "source_key", (F.col("first") - F.col("shift")).alias("source_first"))


def removals(docs: DataFrame, min_lines: int = 3, min_words: int = 8) -> DataFrame:
    """(doc_id, row_key, gone, n_gone): for documents that lose lines, the ranges (first, last) to delete, disjoint and in
    order, and how many lines that is."""
    each = runs(docs, min_lines, min_words).select("doc_id", "row_key", "first", "last")
    by_start = Window.partitionBy(*DOCUMENT).orderBy("first", "last")
    reach = F.max("last").over(by_start.rowsBetween(Window.unboundedPreceding, -1))
    each = each.withColumn("opens", F.coalesce((F.col("first") > reach + 1).cast("int"), F.lit(1)))
    each = each.withColumn("part", F.sum("opens").over(by_start.rowsBetween(Window.unboundedPreceding, 0)))
    joined = each.groupBy(*DOCUMENT, "part").agg(F.min("first").alias("first"), F.max("last").alias("last"))
    return joined.groupBy(*DOCUMENT).agg(F.array_sort(F.collect_list(F.struct("first", "last"))).alias("gone"), F.sum(F.col("last") - F.col("first") + 1).alias("n_gone"))


def marked(docs: DataFrame, min_lines: int = 3, min_words: int = 8) -> DataFrame:
    """(row, gone, n_gone, lines): the documents as one struct each, with what they lose; null where that is nothing.

    The texts move once. The ranges are the side that is hashed: a few numbers for each document that loses lines.
    """
    gone = stored(removals(docs, min_lines, min_words).withColumnsRenamed({"doc_id": "gone_id", "row_key": "gone_key"}), "gone")
    left = docs.select(packed(docs.columns), text_key().alias("row_key"))
    fits = (left.row_key == gone.gone_key) & F.col("row.doc_id").eqNullSafe(gone.gone_id)
    cut = F.when(F.col("gone").isNotNull(), F.split("row.text", "\n", -1))
    return left.join(gone.hint("shuffle_hash"), fits, "left").select("row", "gone", "n_gone", cut.alias("lines"))


def kept_text(lines: str) -> Column:
    """What is left of the text: the lines before each range, and those after the last one. `lines` is a column, so that
    the text is cut once."""
    after = "if(k = 0, 0, gone[k - 1].last + 1)"
    ends = f"concat(gone, array(named_struct('first', size({lines}), 'last', size({lines}))))"
    kept = F.expr(f"array_join(flatten(transform({ends}, (g, k) -> slice({lines}, {after} + 1, g.first - {after}))), '\n')")
    return F.when(F.col("gone").isNull(), F.col("row.text")).otherwise(kept)


def n_lines() -> Column:
    """Lines of the text, by lengths alone."""
    text = F.col("row.text")
    return F.when(text.isNull(), 0).otherwise(F.length(text) - F.length(F.replace(text, F.lit("\n"))) + 1).cast("bigint")


def deduplicated(docs: DataFrame, min_lines: int = 3, min_words: int = 8) -> DataFrame:
    """The documents without later copies of repeated runs; those of which nothing is left go. Columns stay as they are."""
    left = marked(docs, min_lines, min_words).where(F.col("gone").isNull() | (F.col("n_gone") < n_lines()))
    return unpacked(left, docs.columns, text=kept_text("lines"))


def counted(docs: DataFrame, min_lines: int = 3, min_words: int = 8) -> DataFrame:
    """One row per document: doc_id, n_lines, n_removed, and the SHA-256 of what is left of the text."""
    out = marked(docs.select("doc_id", "text"), min_lines, min_words)
    return out.select("row.doc_id", n_lines().alias("n_lines"), F.coalesce("n_gone", F.lit(0)).cast("bigint").alias("n_removed"), F.sha2(F.coalesce(kept_text("lines"), F.lit("")), 256).alias("text_sha256"))
