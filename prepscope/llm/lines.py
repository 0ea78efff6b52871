"""Line deduplication by a suffix array over line-ID sequences, with DataFrame functions only.

A line that occurs once ends every repeated run, so the sequences are the islands of repeated lines in all documents; islands with fewer than
``min_words`` words hold no counting run and go at once.  Every line of an island is the start of a suffix, which ends with its island.

Suffix array by prefix doubling, across all documents: the rank of a suffix by its first line is the place of that line's ID among all IDs.  From ranks by the
first m lines come those by 2m: each suffix is joined with the suffix m lines on, the different pairs (rank, rank m on) are sorted by range,
and a pair's place is the new rank; a suffix that ends before has nothing there, which sorts first.  Ranks follow the order of the suffixes; all levels are kept.  It ends when
no rank is split any more, or no island is longer, or all prefixes that are looked up below are ranked, whose longest the data tell: with lines of few words, or a
large ``min_words``, that is as many lines as it takes.

A run counts if it has ``min_words`` words or more.  The suffixes that share a counting prefix are neighbours in the array, a longest-common-prefix interval;
the levels tell which these are: two prefixes of n lines are equal exactly if the ranks at level m, the largest power of two up to n, are equal for their first m and
their last m lines.  Every maximal repeated run is the union of its tightest counting runs, the shortest counting ones from each of its lines on and up to each of its
lines, so one interval for each of these says it all: all but the first of an interval, in order of (id, position), are later copies, and what later copies cover is
deleted.  A stretch is thus deleted exactly if it belongs to some counting run that occurs at an earlier place.

Skew: counts are pre-aggregated, and joins on hot lines, ranks or runs are salted.  Texts travel once.

Defined results: blank lines (spaces, tabs, carriage returns only) are no part of the sequence, and are deleted inside a deleted run;
words are parts of a line between spaces.  Null text stays null.  Null ids stand first.  Rows with equal id and text are one
document and get one result each; documents that repeat an id with other texts stand in order of their texts' hashes.  A document may lose all lines: its text is then empty.
Input columns come back as they are but for the text, whatever their names; with ``stats``, input columns called lines_in or lines_deleted give way to the statistics.
An empty table gives an empty result.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from .common import discard, facts_of, salted_join, staged

MIN_WORDS = 50
STATS = ("lines_in", "lines_deleted")


def _lines(docs: DataFrame, id_col: str, text_col: str) -> DataFrame:
    """(id, h, k, i, words, a, b): every non-blank line; k counts these, i all lines."""
    src = docs.where(F.col(text_col).isNotNull()).select(F.col(id_col).alias("id"), F.xxhash64(text_col).alias("h"), F.split(text_col, "\n").alias("l"))
    full = F.filter(F.transform("l", lambda x, i: F.struct(i.alias("i"), F.trim(F.translate(x, "\t\r", "  ")).alias("t"), x.alias("x"))), lambda s: s.t != "")
    each = src.select("id", "h", F.posexplode(full).alias("k", "s"))
    words = F.size(F.array_remove(F.split("s.t", " "), ""))
    return each.select("id", "h", "k", F.col("s.i").alias("i"), words.alias("words"), F.xxhash64("s.x").alias("a"), F.xxhash64(F.lit(1), "s.x").alias("b"))


def _in_order(table: DataFrame, *keys: str) -> DataFrame:
    """Adds ``rank``: numbers from 1 that follow the order of the keys, which are different in all rows."""
    return table.repartitionByRange(*keys).sortWithinPartitions(*keys).withColumn("rank", F.monotonically_increasing_id() + 1)


def islands(docs: DataFrame, id_col: str, text_col: str, min_words: int) -> DataFrame:
    """(p, id, h, k, i, g, back, left, c0, c1, rank): the lines of islands of repeated lines with ``min_words`` words or more, written.

    p: a number that goes up by one along an island; left: lines to the island's end, this one included; c0, c1: words of the island before
    this line, and up to its end; rank: the place of the line among all repeated lines.
    """
    lines = staged(_lines(docs, id_col, text_col), "lines")
    again = staged(_in_order(lines.groupBy("a", "b").agg(F.count("*").alias("n")).where("n > 1"), "a", "b"), "line-ranks")
    active = salted_join(lines, again, ["a", "b"], F.xxhash64("id", "h", "k")).select("id", "h", "k", "i", "words", "rank")
    active = active.repartition("id", "h").dropDuplicates(["id", "h", "k"])
    rows = active.withColumn("g", F.col("k") - F.row_number().over(Window.partitionBy("id", "h").orderBy("k")))
    isle = Window.partitionBy("id", "h", "g")
    upto = isle.orderBy("k").rowsBetween(Window.unboundedPreceding, 0)
    rows = rows.withColumn("total", F.sum("words").over(isle)).withColumn("size", F.count("*").over(isle)).where(F.col("total") >= min_words)
    rows = rows.withColumn("c1", F.sum("words").over(upto)).withColumn("back", F.count("*").over(upto))
    rows = rows.select("id", "h", "k", "i", "g", (F.col("size") - F.col("back") + 1).alias("left"), (F.col("c1") - F.col("words")).alias("c0"), "c1", "rank")
    out = staged(rows.sortWithinPartitions("id", "h", "k").select(F.monotonically_increasing_id().alias("p"), "*"), "line-islands")
    discard(lines)
    return out


def suffix_ranks(places: DataFrame, depth: int | None = None) -> tuple[list[DataFrame], DataFrame]:
    """Ranks by the first 1, 2, 4, ... lines: a list of written tables (p, rank, left), and the last of them, the suffix array itself.

    ``places``: (p, rank, left).  Equal suffixes keep equal ranks.  ``depth``: the array need not be sorted by more lines than these.
    """
    now = places.select("p", "rank", "left")
    total, longest, groups = now.agg(F.count("*"), F.max("left"), F.count_distinct("rank")).first()
    levels, m = [now], 1
    while m < (longest or 0) and (depth is None or 2 * m <= depth):
        on = now.select((F.col("p") - m).alias("q"), F.col("rank").alias("second"))
        # the place m lines on belongs to the same island if more than m lines are left
        both = now.join(on, (F.col("p") == F.col("q")) & (F.col("left") > m), "left").select("p", "left", F.col("rank").alias("first"), F.coalesce("second", F.lit(0)).alias("second"))
        pairs = staged(_in_order(both.groupBy("first", "second").agg(F.count("*").alias("n")), "first", "second"), "suffix-order", F.count(F.lit(1)), F.max("n"))
        found, most = facts_of(pairs)
        now = staged(salted_join(both, pairs, ["first", "second"], F.col("p"), known=(total, most or 0)).select("p", "rank", "left"), "suffix-ranks")
        discard(pairs)
        levels.append(now)
        m *= 2
        if found == groups:  # no rank was split
            break
        groups = found
    return levels, now


def _tight_runs(places: DataFrame, min_words: int) -> DataFrame:
    """(id, h, k, i, e, p, n): start, original first and last line, start's number and length in lines of each tightest counting run."""
    isle = Window.partitionBy("id", "h", "g")
    ahead, behind = isle.orderBy("c0").rangeBetween(0, min_words - 1), isle.orderBy("c1").rangeBetween(-(min_words - 1), 0)
    here = F.struct("k", "i", "p", "c0", "c1")
    rows = places.select("id", "h", "g", "c0", "c1", here.alias("at")).withColumn("to", F.last("at").over(ahead)).withColumn("from", F.first("at").over(behind))
    right = F.when(F.col("to.c1") - F.col("c0") >= min_words, F.struct(F.col("at").alias("s"), F.col("to").alias("t")))
    left = F.when(F.col("c1") - F.col("from.c0") >= min_words, F.struct(F.col("from").alias("s"), F.col("at").alias("t")))
    runs = rows.select("id", "h", F.explode(F.array_distinct(F.array_compact(F.array(right, left)))).alias("r"))
    return runs.select("id", "h", F.col("r.s.k").alias("k"), F.col("r.s.i").alias("i"), F.col("r.t.i").alias("e"), F.col("r.s.p").alias("p"), (F.col("r.t.k") - F.col("r.s.k") + 1).alias("n"))


def _named(runs: DataFrame, levels: list[DataFrame]) -> DataFrame:
    """Adds x and y: the ranks, at the largest level that fits, of the run's first and last lines."""
    level = F.least(F.floor(F.log2(F.col("n") + 0.5)).cast("int"), F.lit(len(levels) - 1))
    runs = runs.withColumn("level", level).withColumn("q", F.col("p") + F.col("n") - F.pow(F.lit(2), "level").cast("long"))
    table = None
    for j, t in enumerate(levels):
        one = t.select(F.lit(j).alias("level"), "p", "rank")
        table = one if table is None else table.unionAll(one)
    first = table.select("level", "p", F.col("rank").alias("x"))
    last = table.select("level", F.col("p").alias("q"), F.col("rank").alias("y"))
    return runs.join(first, ["level", "p"]).join(last, ["level", "q"]).drop("level", "q")


def copied_runs(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", min_words: int = MIN_WORDS) -> DataFrame:
    """(id, h, runs array<struct<i, e>>): per document with text hash h, the stretches of lines, ends included, that are later copies."""
    places = islands(docs, id_col, text_col, min_words)
    tight = staged(_tight_runs(places, min_words), "line-tight", F.max("n"))
    # no prefix that is looked up is longer than the longest tightest run
    levels, _ = suffix_ranks(places, facts_of(tight)[0] or 1)
    runs = staged(_named(tight, levels), "line-runs")
    discard(*levels, tight, places)
    place = F.struct("id", "h", "k")
    interval = ["n", "x", "y"]
    first = staged(runs.groupBy(*interval).agg(F.min(place).alias("first"), F.count("*").alias("size")).where("size > 1").withColumnRenamed("size", "count"), "line-intervals")
    later = salted_join(runs, first, interval, F.xxhash64("id", "h", "k", "i", "e"), "count").where(~F.col("first").eqNullSafe(place)).select("id", "h", "i", "e")
    doc = Window.partitionBy("id", "h").orderBy("i", "e")
    reach = F.max("e").over(doc.rowsBetween(Window.unboundedPreceding, -1))
    parts = later.withColumn("new", (reach.isNull() | (F.col("i") > reach)).cast("int")).withColumn("part", F.sum("new").over(doc.rowsBetween(Window.unboundedPreceding, 0)))
    merged = parts.groupBy("id", "h", "part").agg(F.min("i").alias("i"), F.max("e").alias("e"))
    return merged.groupBy("id", "h").agg(F.array_sort(F.collect_list(F.struct("i", "e"))).alias("runs"))


def _without(lines, runs):
    """The lines outside the runs."""
    n = F.size(runs)

    def gap(j):
        start = F.when(j == 0, 0).otherwise(F.element_at(runs, F.greatest(j, F.lit(1)))["e"] + 1)
        stop = F.when(j == n, F.size(lines)).otherwise(F.element_at(runs, F.least(j + 1, n))["i"])
        return F.slice(lines, start + 1, F.greatest(F.lit(0), stop - start))

    return F.flatten(F.transform(F.sequence(F.lit(0), n), gap))


def dedup_lines(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", min_words: int = MIN_WORDS, stats: bool = True) -> DataFrame:
    """``docs`` with later copies of line runs deleted from the text; with ``stats``, also lines_in and lines_deleted."""
    col = lambda c: F.col(f"d.`{c.replace('`', '``')}`")
    runs, found = copied_runs(docs, id_col, text_col, min_words).alias("r"), F.col("r.runs")
    wide = docs.alias("d").join(runs, col(id_col).eqNullSafe(F.col("r.id")) & (F.xxhash64(col(text_col)) == F.col("r.h")), "left")
    lines = F.split(col(text_col), "\n")
    text = F.when(found.isNull(), col(text_col)).otherwise(F.array_join(_without(lines, found), "\n"))
    out = [text.alias(c) if c == text_col else col(c).alias(c) for c in docs.columns if not (stats and c in STATS)]
    if stats:
        gone = F.coalesce(F.aggregate(found, F.lit(0), lambda s, r: s + r["e"] - r["i"] + 1), F.lit(0))
        out += [F.coalesce(F.size(lines), F.lit(0)).cast("long").alias(STATS[0]), gone.cast("long").alias(STATS[1])]
    return wide.select(*out)


#: The same in DuckDB, on the runs' own text instead of ranks, for ids that no two rows share.
ORACLE = f"""
with l as (select doc_id, string_split(text, chr(10)) ls from documents where text is not null),
x as (select doc_id, unnest(ls) x, generate_subscripts(ls, 1) i from l),
w as (select *, len(list_filter(string_split(translate(x, chr(9) || chr(13), '  '), ' '), lambda z: z <> '')) words from x),
y as (select doc_id, i, x, words, row_number() over d k, sum(words) over d c1, sum(words) over d - words c0 from w where words > 0 window d as (partition by doc_id order by i)),
s as (select doc_id, list(x order by k) xs from y group by doc_id),
r as (select a.doc_id, a.k k, b.k m, a.i i, b.i e from y a asof join y b on a.doc_id = b.doc_id and a.c0 + {MIN_WORDS} <= b.c1
    union select b.doc_id, b.k, a.k, b.i, a.i from y a asof join y b on a.doc_id = b.doc_id and a.c1 - {MIN_WORDS} >= b.c0),
t as (select r.*, array_to_string(xs[k:m], chr(10)) run from r join s using (doc_id)),
u as (select *, min((doc_id, k)) over (partition by run) first from t),
gone as (select distinct x.doc_id, x.i from x join u on x.doc_id = u.doc_id and x.i between u.i and u.e where (u.doc_id, u.k) <> u.first),
left_ as (select x.doc_id, string_agg(x.x, chr(10) order by x.i) t from x anti join gone on x.doc_id = gone.doc_id and x.i = gone.i group by x.doc_id),
n as (select doc_id, count(*) n from gone group by doc_id)
select d.doc_id, case when d.text is not null then coalesce(t, '') end text, coalesce(len(ls), 0)::bigint lines_in, coalesce(n, 0)::bigint lines_deleted
    from documents d left join l using (doc_id) left join left_ using (doc_id) left join n using (doc_id)"""
