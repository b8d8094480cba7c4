"""Document fingerprints: a Merkle tree over sections, paragraphs and short pieces.

Sections are parted by blank lines, paragraphs by newlines; a paragraph's leaves are its pieces of 32 characters. The
first 32 characters of a document form a head of their own with leaves of 4, so short texts have several leaves too.
A section ends with its blank lines; unless they are just two newlines, their characters are a paragraph of leaves.
Each inner node hashes its children; the root tests equality, and differing branches show where two texts differ.
The fingerprint is the root and, after a colon, 8 hex digits of each leaf in order.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from .base import materialise, row_mark, same_row, sorted_pieces, whole_text

HEAD, HEAD_PIECE, PIECE = 32, 4, 32
BLANK = r"\n[ \t]*\n\s*"


def tree(text: Column) -> Column:
    """Leaf hashes as sections of paragraphs of leaves: array<array<array<bigint>>>; the head is section 0."""
    head = F.transform(F.regexp_extract_all(F.substring(text, 1, HEAD), F.lit(rf"(?s).{{1,{HEAD_PIECE}}}"), F.lit(0)), lambda x, i: F.xxhash64(i, x))
    pieces_of = lambda p: F.regexp_extract_all(p, F.lit(rf"(?s).{{1,{PIECE}}}"), F.lit(0))
    leaves = lambda p: F.transform(pieces_of(p), lambda x: F.xxhash64(x))
    none = F.array().cast("array<array<bigint>>")
    # Leaves of separators are salted, so no paragraph of the same characters has them.
    ending = lambda s: F.when(s == "\n\n", none).otherwise(F.array(F.transform(pieces_of(s), lambda x: F.xxhash64(F.lit(-1), x))))
    rest = F.substring(text, HEAD + 1, 2**31 - 1)
    ends = F.transform(F.regexp_extract_all(rest, F.lit(BLANK), F.lit(0)), ending)
    body = F.transform(F.split(rest, BLANK, -1), lambda s, i: F.concat(F.transform(F.split(s, "\n", -1), leaves), F.coalesce(F.get(ends, i), none)))
    return F.concat(F.array(F.array(head)), body)


def leaf_codes(node: Column) -> Column:
    """Leaves of a tree in order, 32 bits each."""
    return F.transform(F.flatten(F.flatten(node)), lambda h: F.shiftright(h, 32).cast("int"))


def root(node: Column) -> Column:
    """128-bit root in hex: leaves into paragraphs, paragraphs into sections, sections into the root."""
    sections = F.transform(node, lambda s: F.xxhash64(F.transform(s, lambda p: F.xxhash64(p))))
    return F.md5(F.array_join(F.transform(sections, lambda h: h.cast("string")), ","))


def fingerprint(node: Column, codes: Column) -> Column:
    return F.concat(root(node), F.lit(":"), F.lower(F.array_join(F.transform(codes, lambda c: F.lpad(F.hex(c.cast("long").bitwiseAND(0xFFFFFFFF)), 8, "0")), "")))


def likeness(a: Column, b: Column) -> Column:
    """Shared distinct leaves by the larger number of distinct leaves; two texts without leaves are alike (1)."""
    most = F.greatest(F.size(F.array_distinct(a)), F.size(F.array_distinct(b)))
    return F.when(most == 0, F.lit(1.0)).otherwise(F.size(F.array_intersect(a, b)) / most.cast("double"))


def differing_branches(a: Column, b: Column) -> Column:
    """Places where two trees of hashes part: structs of section and paragraph, by position."""
    sections = F.sequence(F.lit(0), F.greatest(F.size(a), F.size(b)) - 1)

    def within(i: Column) -> Column:
        x, y = F.get(a, i), F.get(b, i)
        many = F.greatest(F.coalesce(F.size(x), F.lit(0)), F.coalesce(F.size(y), F.lit(0)))
        found = F.filter(F.sequence(F.lit(0), many), lambda j: (j < many) & ~F.get(x, j).eqNullSafe(F.get(y, j)))
        return F.transform(found, lambda j: F.struct(i.alias("section"), j.alias("paragraph")))

    return F.flatten(F.transform(sections, within))


def fingerprints(docs: DataFrame) -> DataFrame:
    """doc_id, n_chars, fingerprint of each row; null text counts as empty (no leaves), repeated rows each give a row."""
    made = docs.select("doc_id", whole_text().alias("text")).withColumn("tree", tree(F.col("text"))).withColumn("codes", leaf_codes(F.col("tree")))
    return made.select("doc_id", F.char_length("text").cast("long").alias("n_chars"), fingerprint(F.col("tree"), F.col("codes")).alias("fingerprint"))


def neighbours(docs: DataFrame) -> DataFrame:
    """doc_id, mark, take and the next row (next_id, next_mark) in descending (doc_id, mark); after the last, the first.

    take = floor(n_chars / 3). Only ids and lengths are sorted, in ranges; the rows at the ranges' edges are known to the
    driver, as many as there are ranges. Nulls of doc_id come last. Rows equal in doc_id and text count once."""
    slim = docs.select("doc_id", row_mark().alias("mark"), F.floor(F.char_length(whole_text()) / 3).cast("int").alias("take")).distinct()
    order = [F.col("doc_id").desc_nulls_last(), F.col("mark").desc()]
    pieces = sorted_pieces(slim, *order, label="neighbours")
    heads = {r["piece"]: r for r in pieces.groupBy("piece").agg(F.max(F.struct(F.col("doc_id").isNotNull().alias("has"), "doc_id", "mark")).alias("head")).collect()}
    found = pieces.withColumn("next", F.lead(F.struct(F.col("doc_id"), F.col("mark"))).over(Window.partitionBy("piece").orderBy(*order)))
    if not heads:
        return found.select("doc_id", "mark", "take", F.col("next.doc_id").alias("next_id"), F.col("next.mark").alias("next_mark"))
    held, after = sorted(heads), {}
    for here, there in zip(held, held[1:] + held[:1], strict=True):
        after[here] = heads[there]["head"]
    column = lambda name: F.element_at(F.array(*[F.lit(after[p][name] if p in after else None).cast("long") for p in range(max(held) + 1)]), F.col("piece") + 1)
    inside = F.col("next").isNotNull()
    return found.select(
        "doc_id",
        "mark",
        "take",
        F.when(inside, F.col("next.doc_id")).otherwise(column("doc_id")).alias("next_id"),
        F.when(inside, F.col("next.mark")).otherwise(column("mark")).alias("next_mark"),
    )


def edit_study(docs: DataFrame) -> DataFrame:
    """Fingerprints before and after an edit, and their likeness: see op6 in queries.py.

    The edit replaces the last third of a text by the start of the next document's. Texts are dealt once by row; what
    travels to the row before is the wanted start and the leaves only. n_differing counts the paragraphs in which the
    trees of the text and its edit part, walked from the root down; first_section and first_paragraph are the first such
    place (null: none). Null text counts as empty, whose edit is empty too; repeated rows each give a row; a row alone is
    its own next; other columns are left out; an empty table gives no rows."""
    near = neighbours(docs)
    texts = docs.select("doc_id", whole_text().alias("text")).withColumn("mark", row_mark())
    ahead = materialise(near.select(F.col("next_id").alias("doc_id"), F.col("next_mark").alias("mark"), F.col("doc_id").alias("to_id"), F.col("mark").alias("to_mark"), "take"), "edit-requests")
    sent = texts.join(ahead, same_row(texts, ahead, "doc_id", "mark")).select(
        "to_id", "to_mark", "take", F.substring(texts["text"], F.lit(1), F.col("take")).alias("start"), leaf_codes(tree(texts["text"])).alias("next_codes")
    )
    # Repeated rows have sent the same more than once.
    sent = sent.groupBy("to_id", "to_mark").agg(F.first("take").alias("take"), F.first("start").alias("start"), F.first("next_codes").alias("next_codes"))
    own = texts.join(sent, texts["doc_id"].eqNullSafe(sent["to_id"]) & texts["mark"].eqNullSafe(sent["to_mark"]))
    length = F.char_length("text")
    edited = F.when(F.col("take") == 0, F.col("text")).otherwise(F.concat(F.substring(F.col("text"), F.lit(1), length - F.col("take")), F.col("start")))
    own = own.select("doc_id", length.cast("long").alias("n_chars"), tree(F.col("text")).alias("tree"), "next_codes", edited.alias("edited"))
    own = own.withColumn("edited_tree", tree(F.col("edited")))
    codes, after = leaf_codes(F.col("tree")), leaf_codes(F.col("edited_tree"))
    parted = differing_branches(F.col("tree"), F.col("edited_tree"))
    own = own.select("doc_id", "n_chars", F.sha2("edited", 256).alias("edited_sha256"), "tree", "edited_tree", codes.alias("codes"), after.alias("after"), "next_codes", parted.alias("parted"))
    return own.select(
        "doc_id",
        "n_chars",
        "edited_sha256",
        fingerprint(F.col("tree"), F.col("codes")).alias("fingerprint"),
        fingerprint(F.col("edited_tree"), F.col("after")).alias("edited_fingerprint"),
        likeness(F.col("codes"), F.col("after")).alias("near_edited"),
        likeness(F.col("codes"), F.col("next_codes")).alias("near_next"),
        F.size("parted").alias("n_differing"),
        F.get("parted", F.lit(0))["section"].alias("first_section"),
        F.get("parted", F.lit(0))["paragraph"].alias("first_paragraph"),
    )
