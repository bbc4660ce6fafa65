"""Exact deduplication by content-defined chunk recipes (DataFrame functions only).

A text, with white-space runs made one space, is cut where its own content says so; each chunk gets an
8-byte identifier that is verified against the chunk's SHA-256 over the whole corpus, and two documents are
equal when their ordered identifier lists (recipes) are equal, which their SHA-256 tells. Long texts are read once, where they lie:
only identifiers, digests and recipes travel.

Defined results: null text counts as empty, an empty text has an empty recipe and equals every other
empty text; repeated doc_ids count as separate rows of their group and are kept together;
a null doc_id is kept only where its group has no other; an empty table gives an empty result;
other columns of the input are never read.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from .common import cut_lineage, kept_rows, lookup, pick, sized, stored, text_or_empty

#: A cut falls behind a space after a vowel, one of n/s/t and up to two more characters, before a-h; never
#: before 192 characters of a chunk and always at 2048.
CHUNK_PATTERN = r"(?s).{192,2048}?[aeiou][nst]\S{0,2} (?=[a-hA-H])|(?s).{1,2048}"


def normalised(text: Column) -> Column:
    return F.regexp_replace(text_or_empty(text), r"[\x20\x09-\x0D]+", " ")


def chunks_of(text: Column) -> Column:
    return F.regexp_extract_all(text, F.lit(CHUNK_PATTERN), F.lit(0))


def recipes(docs: DataFrame) -> DataFrame:
    """doc_id, text_sha256, parts: array of (chunk_id, chunk_sha) in text order. One pass, no shuffle."""
    text = pick(docs, "doc_id", "text").select("doc_id", normalised(F.col("text")).alias("norm"))
    return text.select(
        "doc_id",
        F.sha2("norm", 256).alias("text_sha256"),
        F.transform(chunks_of(F.col("norm")), lambda c: F.struct(F.xxhash64(c).alias("chunk_id"), F.unhex(F.sha2(c, 256)).alias("chunk_sha"))).alias("parts"),
    )


def chunk_store(parts: DataFrame) -> DataFrame:
    """Distinct chunks: chunk_id, chunk_sha, n_copies; counted on the map side first, so hot chunks stay small."""
    return parts.select(F.explode("parts").alias("p")).groupBy("p.chunk_id", "p.chunk_sha").agg(F.count("*").alias("n_copies"))


def unverified(store: DataFrame) -> DataFrame:
    """Identifiers (chunk_id) that stand for more than one chunk: about n^2 / 2^65 of n chunks, so normally none."""
    return stored(store.groupBy("chunk_id").agg(F.count("*").alias("n")).filter("n > 1").select("chunk_id"))


def group_equal(parts: DataFrame, collided: DataFrame) -> DataFrame:
    """doc_id, keep_id, group_size, kept, text_sha256, n_chunks from verified recipes; ``parts`` has a number of each row (row).

    Where a recipe has collided identifiers, the digests of those chunks, in order, are part of it.
    """
    listing = F.concat_ws(",", F.transform("parts", lambda p: p["chunk_id"].cast("string")))
    if collided.limit(1).count():
        doubtful = parts.select("row", F.posexplode("parts").alias("pos", "p")).select("row", "pos", "p.chunk_id", "p.chunk_sha").join(sized(collided), "chunk_id", "left_semi")
        shas = doubtful.groupBy("row").agg(F.array_sort(F.collect_list(F.struct("pos", "chunk_sha"))).alias("shas"))
        parts = parts.join(shas, "row", "left")
        listing = F.concat_ws("|", listing, F.concat_ws(",", F.transform("shas", lambda s: F.hex(s["chunk_sha"]))))
    # lists of any length are compared, and travel, as their 256-bit digests
    listed = parts.withColumn("recipe", F.unhex(F.sha2(listing, 256)))
    listed = listed.select("doc_id", "text_sha256", "recipe", F.size("parts").cast("long").alias("n_chunks"))
    groups = listed.groupBy("recipe").agg(F.min("doc_id").alias("keep_id"), F.count("*").alias("group_size"))
    # a recipe that very many documents have is looked up by broadcast: no task holds all its rows
    return lookup(listed, groups, "recipe").select("doc_id", "keep_id", "group_size", F.col("doc_id").eqNullSafe(F.col("keep_id")).alias("kept"), "text_sha256", "n_chunks")


def exact_duplicates(docs: DataFrame) -> DataFrame:
    """One row per document, dropped ones too; of equal texts the row with the smallest doc_id is kept."""
    parts = cut_lineage(recipes(docs).withColumn("row", F.monotonically_increasing_id()))
    return group_equal(parts, unverified(chunk_store(parts)))


def drop_exact_duplicates(docs: DataFrame) -> DataFrame:
    return kept_rows(docs, exact_duplicates(docs).filter("kept"))


ORACLE = r"""
WITH n AS (SELECT doc_id, regexp_replace(coalesce(text, ''), '[\x20\x09-\x0D]+', ' ', 'g') AS t FROM documents),
c AS (SELECT doc_id, t FROM n)
SELECT doc_id, min(doc_id) OVER w AS keep_id, count(*) OVER w AS group_size, doc_id = min(doc_id) OVER w AS kept, sha256(t) AS text_sha256
FROM c WINDOW w AS (PARTITION BY t)
"""
