"""Benchmark decontamination with spaced seeds, in DataFrame operations only.

A seed hashes the words at the chosen positions of a fixed mask and ignores the others. Seeds of the
benchmark items are joined with the seeds at every word of every document; where one hits, item and
document are laid over each other and the words that agree are counted around the hit. A document is
contaminated by an item if some window of WINDOW aligned words agrees in at least WINDOW - MISMATCHES
of them; an item shorter than the window must occur word for word. The two masks together find every
such window: whatever MISMATCHES positions of WINDOW are substituted, one mask fits between them.

Words are the white-space runs of the lower-cased text. The seeds of a block of items are broadcast
behind a check of their number; a larger benchmark is taken in blocks, each against all documents.

Defined results: null and empty texts are clean; items with fewer than five words (or null) are too
short to identify and match nothing; rows that share a doc_id share their result; equal items are
all reported; an empty benchmark leaves every document clean; extra columns are ignored.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, SparkSession, functions as F

from gridloom.llm.common import without

#: Chosen word positions; the second ignores positions 3 and 5. Lossless for two substitutions in 13 words.
MASKS = ((0, 1, 2, 3, 4), (0, 1, 2, 4, 6))
WINDOW = 13
MISMATCHES = 2
LEAST_WORDS = 5
#: Seeds of one broadcast block: at most about 200 MB with the items' words.
BLOCK_SEEDS = 1_000_000


def _words(text: Column) -> Column:
    return F.array_remove(F.split(F.lower(text), r"[ \t\n\x0B\f\r]+"), "")


def _seed(mask: int, words: str, at: str) -> str:
    """SQL of the seed's hash; null where the mask leaves the text."""
    offsets = MASKS[mask]
    parts = ", ".join(f"get({words}, {at} + {o})" for o in offsets)
    return f"CASE WHEN {at} + {offsets[-1]} < size({words}) THEN xxhash64({mask}, {parts}) END"


def item_seeds(benchmark: DataFrame, item_col: str = "item_id", text_col: str = "text") -> DataFrame:
    """seed, item (its id, its word hashes) and the place of the seed in the item, one row each."""
    items = (
        benchmark.select(F.col(f"`{item_col}`").alias("item_id"), _words(F.coalesce(F.col(f"`{text_col}`").cast("string"), F.lit(""))).alias("w"))
        .where(F.size("w") >= LEAST_WORDS)
        .select("item_id", F.transform("w", lambda x: F.xxhash64(x)).alias("item"))
    )
    placed = items.select("item_id", "item", F.posexplode("item").alias("item_at", "_"))
    seeds = F.explode(F.array(*[F.struct(F.lit(m).alias("mask"), F.expr(_seed(m, "item", "item_at")).alias("seed")) for m in range(len(MASKS))]))
    return placed.select("item_id", "item", "item_at", seeds.alias("s")).select("item_id", "item", "item_at", "s.mask", "s.seed").where("seed IS NOT NULL")


def _hits(docs: DataFrame, seeds: DataFrame) -> DataFrame:
    """(doc_id, item_id) whose words agree around a hit; a map over documents without a shuffle."""
    hashed = docs.select("doc_id", F.transform("w", lambda x: F.xxhash64(x)).alias("h"))
    # the outer form: the inner one infers a filter that would cut and hash every text twice
    placed = hashed.select("doc_id", "h", F.posexplode_outer("h").alias("at", "_"))
    each = ", ".join(_seed(m, "h", "at") for m in range(len(MASKS)))
    probed = placed.select("doc_id", "h", "at", F.expr(f"explode(array({each}))").alias("seed"))
    met = probed.join(F.broadcast(seeds), "seed")
    # of hits in a row on one diagonal with one mask, the first is enough
    again = " OR ".join(
        f"(mask = {m} AND " + " AND ".join(f"get(h, at - 1 + {o}) = get(item, item_at - 1 + {o})" for o in offsets) + ")" for m, offsets in enumerate(MASKS)
    )
    first = met.where(F.expr(f"at = 0 OR item_at = 0 OR NOT coalesce({again}, false)"))
    # the part of the document under the item, as words of both
    lo, hi = "greatest(at - item_at, 0)", "least(at - item_at + size(item), size(h))"
    laid = first.select(
        "doc_id", "item_id", F.size("item").alias("n"),
        F.expr(f"slice(h, {lo} + 1, {hi} - {lo})").alias("ours"), F.expr(f"slice(item, {lo} - at + item_at + 1, {hi} - {lo})").alias("theirs"),
    )
    agree = "zip_with(ours, theirs, (x, y) -> CASE WHEN x = y THEN 1 ELSE 0 END)"
    enough = (
        f"CASE WHEN n < {WINDOW} THEN aggregate({agree}, 0, (x, y) -> x + y) = n "
        f"WHEN size(ours) < {WINDOW} THEN false "
        f"ELSE exists(sequence(0, size(ours) - {WINDOW}), s -> aggregate(slice({agree}, s + 1, {WINDOW}), 0, (x, y) -> x + y) >= {WINDOW - MISMATCHES}) END"
    )
    # exploded, not filtered: a filter would sink into the join's condition, whose higher-order
    # functions have no generated code, and the rows in front of the join would pile up there
    return laid.select("doc_id", "item_id", F.expr(f"explode(array({enough}))").alias("enough")).where("enough").select("doc_id", "item_id")


def contamination(docs: DataFrame, benchmark: DataFrame, id_col: str = "doc_id", text_col: str = "text", item_col: str = "item_id", item_text_col: str = "text") -> DataFrame:
    """doc_id and the sorted item_ids found in it; only documents with at least one."""
    words = docs.select(F.col(f"`{id_col}`").alias("doc_id"), _words(F.coalesce(F.col(f"`{text_col}`").cast("string"), F.lit(""))).alias("w"))
    seeds = item_seeds(benchmark, item_col, item_text_col)
    blocks = -(-seeds.count() // BLOCK_SEEDS) or 1
    found = None
    for k in range(blocks):
        part = seeds if blocks == 1 else seeds.where(F.pmod(F.xxhash64("item_id"), F.lit(blocks)) == k)
        hits = _hits(words, part)
        found = hits if found is None else found.unionByName(hits)
    return found.groupBy("doc_id").agg(F.sort_array(F.collect_set("item_id")).alias("items"))


def decontaminate(docs: DataFrame, benchmark: DataFrame, id_col: str = "doc_id", **columns) -> DataFrame:
    """``docs`` without contaminated rows, all columns kept."""
    return without(docs, id_col, contamination(docs, benchmark, id_col=id_col, **columns).select("doc_id"))


def query(spark: SparkSession, sf_dir: str) -> DataFrame:
    """One row per document: doc_id, contaminated, n_items, items (ids joined by commas)."""
    docs = spark.read.parquet(f"{sf_dir}/documents.parquet")
    found = contamination(docs, spark.read.parquet(f"{sf_dir}/benchmark.parquet"))
    joined = docs.select("doc_id").join(found.withColumnRenamed("doc_id", "_id"), F.col("doc_id").eqNullSafe(F.col("_id")), "left")
    return joined.select(
        "doc_id", F.col("items").isNotNull().alias("contaminated"), F.coalesce(F.size("items"), F.lit(0)).cast("long").alias("n_items"),
        F.coalesce(F.array_join(F.transform("items", lambda x: x.cast("string")), ","), F.lit("")).alias("items"),
    )


#: Brute force: every aligned pair of equal words, counted over sliding windows.
FLAGGED_SQL = f"""
bw AS (SELECT item_id, list_filter(regexp_split_to_array(lower(coalesce(text, '')), '[ \\t\\n\\x0B\\f\\r]+'), lambda x: x <> '') AS w FROM benchmark),
dw AS (SELECT doc_id, list_filter(regexp_split_to_array(lower(coalesce(text, '')), '[ \\t\\n\\x0B\\f\\r]+'), lambda x: x <> '') AS w FROM {{docs}}),
b AS (SELECT item_id, len(w) AS n, unnest(w) AS word, generate_subscripts(w, 1) - 1 AS pos FROM bw WHERE len(w) >= {LEAST_WORDS}),
d AS (SELECT doc_id, len(w) AS m, unnest(w) AS word, generate_subscripts(w, 1) - 1 AS pos FROM dw WHERE len(w) >= {LEAST_WORDS}),
same AS (SELECT doc_id, item_id, n, m, d.pos - b.pos AS diag, b.pos AS pos FROM d JOIN b USING (word)),
rich AS (SELECT * FROM same QUALIFY count(*) OVER (PARTITION BY doc_id, item_id, diag) >= least(n, {WINDOW - MISMATCHES})),
near AS (SELECT *, count(*) OVER (PARTITION BY doc_id, item_id, diag ORDER BY pos RANGE BETWEEN {WINDOW - 1} PRECEDING AND CURRENT ROW) AS here,
  count(*) OVER (PARTITION BY doc_id, item_id, diag) AS total FROM rich),
flagged AS (SELECT DISTINCT doc_id, item_id FROM near
  WHERE CASE WHEN n < {WINDOW} THEN total = n ELSE here >= {WINDOW - MISMATCHES} AND least(diag + n, m) - greatest(diag, 0) >= {WINDOW} END)
"""

ORACLE = f"""
WITH {FLAGGED_SQL.format(docs='documents')},
listed AS (SELECT doc_id, count(*) AS n_items, string_agg(item_id::VARCHAR, ',' ORDER BY item_id) AS items FROM flagged GROUP BY doc_id)
SELECT documents.doc_id, listed.doc_id IS NOT NULL AS contaminated, coalesce(n_items, 0) AS n_items, coalesce(items, '') AS items
FROM documents LEFT JOIN listed ON documents.doc_id = listed.doc_id
"""
