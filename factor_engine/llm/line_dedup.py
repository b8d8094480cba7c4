"""Line deduplication by a suffix array over line ids, built by prefix doubling.

A suffix starts at a line. Its rank at depth k orders suffixes by their first k lines; suffixes of one rank are an
interval of the suffix array whose longest common prefix is at least k lines. Depths double until every interval is a
single suffix, so the deepest interval of a suffix holds its longest repeats. The first suffix of an interval is its
origin; a later one agrees with it for that depth and less than four times as far, which a comparison of line ids settles.
What agrees is a repeated run: the first copy stays, the lines of every later one are deleted.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from .base import materialise, row_mark, spread_join, whole_text

NEWLINE = "\n"
PLACE = ("doc_id", "mark", "pos")


def line_suffixes(docs: DataFrame) -> DataFrame:
    """One row per line: where it stands and a 128-bit id of its content. Rows equal in doc_id and text count once."""
    lines = F.posexplode(F.split(whole_text(), NEWLINE, -1)).alias("pos", "line")
    rows = docs.select("doc_id", row_mark().alias("mark"), lines)
    return rows.select(*PLACE, F.xxhash64("line").alias("k1"), F.xxhash64("line", F.lit(1)).alias("k2"), F.rlike("line", F.lit(r"\S")).alias("worded"))


def rank_keys(suffixes: DataFrame, keys: list[str], label: str) -> tuple[DataFrame, tuple[int, int]] | None:
    """Ranks of the keys that at least two suffixes have, in their order: keys, rank, the first suffix, and n suffixes.
    With it the sum and the largest of n. None if all suffixes differ.

    Ranges of keys are sorted, and a rank is the range's number and the place in it; they are written at once, so a lost
    task can't number them anew. Counts combine on the map side: a key that a third of all lines share is one row per
    task here."""
    place = F.struct(*PLACE)
    shared = suffixes.groupBy(*keys).agg(F.min(place).alias("first"), F.max(place).alias("last"), F.count("*").alias("n")).where("first != last").drop("last")
    ranked = materialise(shared.repartitionByRange(*keys).sortWithinPartitions(*keys).withColumn("rank", F.monotonically_increasing_id()), f"ranks-{label}")
    total, most = ranked.agg(F.sum("n"), F.max("n")).first()
    return (ranked, (total, most)) if total else None


def suffix_levels(docs: DataFrame, min_lines: int) -> list[tuple[int, DataFrame]]:
    """The suffix array's intervals at depths 1, 2, ... min_lines, 4 min_lines, 16 min_lines, ... until none is shared:
    from min_lines on, each round doubles twice, as its sort compares four ranks in a row.

    Per depth the suffixes whose first lines stand elsewhere too: place, rank, the interval's first place, and whether
    the line has text. Ranks follow the order of line ids. A suffix that is alone at some depth, or ends before it, is
    alone at all greater ones and drops out, so later rounds move only repeated material."""
    levels, depth, suffixes, keys = [], 1, line_suffixes(docs), ["k1", "k2"]
    by_doc = Window.partitionBy("doc_id", "mark").orderBy("pos")
    while True:
        found = rank_keys(suffixes, keys, f"depth-{depth}")
        if found is None:
            return levels
        named = spread_join(suffixes, found[0], keys, PLACE, counted=found[1]).select(*PLACE, "rank", "first", "worded")
        level = materialise(named.distinct() if depth == 1 else named, f"suffixes-{depth}")  # repeated rows
        levels.append((depth, level))
        steps = [depth, 2 * depth, 3 * depth] if depth >= min_lines else [min(depth, min_lines - depth)]
        keys = [f"k{k}" for k in range(1, len(steps) + 2)]
        ahead = [F.max("rank").over(by_doc.rangeBetween(step, step)).alias(key) for step, key in zip(steps, keys[1:], strict=True)]
        suffixes = level.select(*PLACE, F.col("rank").alias("k1"), *ahead, "worded").na.drop(subset=keys)
        depth += steps[-1]


def later(level: DataFrame) -> DataFrame:
    return level.where(F.struct(*PLACE) != F.col("first"))


RUN = "doc_id, mark, pos as first_line, length as n_lines, o_id as origin_id, o_mark as origin_mark, o_pos as origin_line".split(", ")


def runs_of(levels: list[tuple[int, DataFrame]], min_lines: int) -> DataFrame | None:
    """Maximal repeated runs of min_lines lines or more, later copies only: the columns of RUN; None if there are none.

    A suffix's origin is the first place of its deepest shared interval. A suffix that carries on its predecessor's run
    starts none of its own; of the runs left in a document, those inside an earlier one go."""
    deep = [later(level).select(*PLACE, F.struct(F.lit(depth).alias("depth"), "first").alias("top")) for depth, level in levels if depth >= min_lines]
    if not deep:
        return None
    late = deep[0]
    for more in deep[1:]:
        late = late.unionByName(more)
    by_doc = Window.partitionBy("doc_id", "mark").orderBy("pos")
    late = late.groupBy(*PLACE).agg(F.max("top").alias("top")).select(*PLACE, F.col("top.depth").alias("length"), F.col("top.first.doc_id").alias("o_id"), F.col("top.first.mark").alias("o_mark"), F.col("top.first.pos").alias("o_pos"))
    before = F.first(F.struct(F.col("o_id"), F.col("o_mark"), (F.col("o_pos") + 1).alias("o_pos"))).over(by_doc.rangeBetween(-1, -1))
    late = late.withColumn("before", before)
    runs = materialise(late.where(~F.col("before").eqNullSafe(F.struct("o_id", "o_mark", "o_pos"))).drop("before"), "run-starts")
    # A run agrees for its depth and for less than four times that: the lines in between are compared one by one.
    line = levels[0][1]
    own, origin = (line.select(*(F.col(c).alias(f"{side}_{c}") for c in (*PLACE, "rank"))) for side in ("x", "y"))
    steps = runs.withColumn("t", F.explode(F.sequence(F.col("length"), 4 * F.col("length") - 1)))
    at = lambda side, i, m, p: F.col(i).eqNullSafe(F.col(f"{side}_doc_id")) & (F.col(m) == F.col(f"{side}_mark")) & (F.col(p) + F.col("t") == F.col(f"{side}_pos"))
    both = steps.join(own, at("x", "doc_id", "mark", "pos"), "left").join(origin, at("y", "o_id", "o_mark", "o_pos"), "left")
    parted = F.min(F.when(~F.coalesce(F.col("x_rank") == F.col("y_rank"), F.lit(False)), F.col("t")))
    runs = both.groupBy(*PLACE, "o_id", "o_mark", "o_pos").agg(parted.alias("length"))
    reached = F.max(F.col("pos") + F.col("length")).over(by_doc.rowsBetween(Window.unboundedPreceding, -1))
    return runs.withColumn("reached", reached).where("reached is null or pos + length > reached").selectExpr(*RUN)


def repeated_runs(docs: DataFrame, min_lines: int = 2) -> DataFrame:
    """Maximal runs of lines that stood earlier, with their origin: doc_id, mark, first_line, n_lines, origin_id,
    origin_mark, origin_line. Runs may overlap; each is as long as it agrees with its origin. Null text is one empty
    line, repeated rows count once, an empty table gives no rows."""
    found = runs_of(suffix_levels(docs, min_lines), min_lines)
    if found is None:
        types = dict(docs.dtypes)["doc_id"]
        return docs.sparkSession.createDataFrame([], f"doc_id {types}, mark long, first_line int, n_lines int, origin_id {types}, origin_mark long, origin_line int")
    return found


def later_texts(docs: DataFrame) -> DataFrame:
    """doc_id and mark of documents whose whole text an earlier doc_id has; ids and hashes travel, texts don't."""
    keyed = docs.select("doc_id", row_mark().alias("mark"), F.xxhash64(whole_text(), F.lit(1)).alias("k2"))
    place = F.struct("doc_id")
    shared = keyed.groupBy("mark", "k2").agg(F.min(place).alias("first"), F.max(place).alias("last"), F.count("*").alias("n")).where("first != last").drop("last")
    shared = materialise(shared, "shared-texts")
    return spread_join(keyed, shared, ["mark", "k2"], ("doc_id",)).where(F.struct("doc_id") != F.col("first")).select("doc_id", "mark").distinct()


def kept_lines(lines: Column, gone: Column) -> Column:
    return F.transform(F.array_except(F.sequence(F.lit(0), F.size(lines) - 1), gone), lambda i: F.get(lines, i))


def dedup_lines(docs: DataFrame, min_lines: int = 2, single: bool = False, copies: bool = False) -> DataFrame:
    """docs with later copies of repeated line runs taken out of text; adds n_lines, n_removed, n_runs and longest_run.

    Lines are split at newlines; a run is min_lines or more lines that stood, equal line by line, at a smaller
    (doc_id, then text mark, then line). n_runs counts the maximal runs of `repeated_runs`, longest_run is the lines of
    the longest. With `single`, one line with text (anything but white space) is deleted too where it stood earlier, and
    blank lines go only within longer runs. Runs are judged on the input. Null text has one empty line and stays null
    unless that goes. Repeated rows are one document. With `copies`, documents that lose lines and whose whole text an
    earlier doc_id has are left out. Columns of the four names are replaced, all others pass through; an empty table
    gives no rows."""
    added = ("n_lines", "n_removed", "n_runs", "longest_run")
    base = docs.drop(*added).withColumn("_mark", row_mark())
    keep = [c for c in base.columns if c != "_mark"]
    levels = suffix_levels(docs.select("doc_id", "text"), min_lines)
    runs = runs_of(levels, min_lines)
    none = F.array().cast("array<int>")
    spans = []
    if runs is not None:
        spans.append(runs.select("doc_id", "mark", F.col("first_line").alias("a"), F.col("n_lines").alias("n"), F.lit(True).alias("run")))
    if single and levels:
        spans.append(later(levels[0][1]).where("worded").select("doc_id", "mark", F.col("pos").alias("a"), F.lit(1).alias("n"), F.lit(False).alias("run")))
    if spans:
        found = spans[0] if len(spans) == 1 else spans[0].unionByName(spans[1])
        own = F.struct("a", "n")
        found = found.groupBy(F.col("doc_id").alias("_id"), F.col("mark").alias("_found")).agg(
            F.collect_set(own).alias("_spans"), F.count_if("run").alias("_runs"), F.coalesce(F.max(F.when(F.col("run"), F.col("n"))), F.lit(0)).alias("_longest")
        )
        if copies:
            whole = later_texts(docs).select(F.col("doc_id").alias("_copy_id"), F.col("mark").alias("_copy_mark"), F.lit(True).alias("_copy"))
            found = found.join(whole, found["_id"].eqNullSafe(whole["_copy_id"]) & (found["_found"] == whole["_copy_mark"]), "left").drop("_copy_id", "_copy_mark")
        base = base.join(found, base["doc_id"].eqNullSafe(found["_id"]) & (base["_mark"] == found["_found"]), "left")
        base = base.where("_copy is null") if copies else base
    else:
        base = base.withColumn("_spans", F.lit(None).cast("array<struct<a:int,n:int>>")).withColumn("_runs", F.lit(0)).withColumn("_longest", F.lit(0))
    gone = F.array_distinct(F.flatten(F.transform("_spans", lambda s: F.sequence(s["a"], s["a"] + s["n"] - 1))))
    out = base.withColumn("_lines", F.split(whole_text(), NEWLINE, -1)).withColumn("_gone", F.coalesce(gone, none))
    text = F.when(F.col("_spans").isNull(), F.col("text")).otherwise(F.array_join(kept_lines(F.col("_lines"), F.col("_gone")), NEWLINE))
    return out.select(
        *[text.alias("text") if c == "text" else F.col(c) for c in keep],
        F.size("_lines").cast("long").alias("n_lines"),
        F.size("_gone").cast("long").alias("n_removed"),
        F.coalesce("_runs", F.lit(0)).cast("long").alias("n_runs"),
        F.coalesce("_longest", F.lit(0)).cast("long").alias("longest_run"),
    )
