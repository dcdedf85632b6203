"""Exact line deduplication that returns compressed keep bitmaps, in DataFrame functions only.

Lines become 96-bit hashes with their document and position. Hashes are range-partitioned, each range is sorted by hash, then
document (largest first) and position, and windows stream over the sorted runs without another exchange: the first document
of a run is the one that keeps the line, the number of documents met so far tells whether it is common. One row of a run is
enough to decide it, so nothing is joined by hash.

Hashes whose rows exceed a range's fair share are found by counts of a fixed number of hash cells. Rows of such cells are salted
by document, so that one very common line spreads over many ranges; their runs are summed to one row a salt and hash, and these few
rows are joined back. Documents get back the lines to drop as runs (first, last), a run-length code of the bitmap, never text.

Defined results: null text is one empty line; a null id is the smallest id; rows that repeat an id are one
document when holders of a line are counted, each with a bitmap of its own; extra columns are left alone.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from pdftree.llm.common import ascii_lower, broadcast_if_small, materialise, scratch

STRIP = " \t\n\u000b\f\r"
#: Hash cells whose rows are counted to find very common lines.
CELLS = 1 << 16
NO_ID = -(2**63)


def _doc_key(doc_id: Column) -> Column:
    return F.coalesce(doc_id.cast("long"), F.lit(NO_ID))


def line_keys(text: Column) -> Column:
    """The keys of all lines of a text, in order."""
    return F.transform(F.split(ascii_lower(F.coalesce(text, F.lit(""))), "\n", -1), lambda line: F.btrim(line, F.lit(STRIP)))


def occurrences(docs: DataFrame, doc_id: str, text: str, min_chars: int) -> DataFrame:
    """(h1, h2, doc, body, pos) of every line long enough to count; body tells rows of one id apart."""
    rows = docs.select(_doc_key(F.col(doc_id)).alias("doc"), F.xxhash64(F.col(text)).alias("body"), F.posexplode(line_keys(F.col(text))).alias("pos", "key"))
    return rows.filter(F.length("key") >= min_chars).select(F.xxhash64("key").alias("h1"), F.hash("key").alias("h2"), "doc", "body", "pos")


def _runs(lines: DataFrame, ranges: int) -> DataFrame:
    """lines in sorted ranges of their hashes, with salts (null unless the hash is in a crowded cell), keeper (the largest document
    of the run), holders (documents of the run) and whether the row is the run's first."""
    cell = F.pmod("h1", F.lit(CELLS)).alias("cell")
    counts = materialise(lines.groupBy(cell).agg(F.count("*").alias("k")), "cells")
    fair = max(1, (counts.agg(F.sum("k")).first()[0] or 0) // ranges)
    # Fewer than `ranges` cells hold more than a fair share, so this side is bounded.
    crowded = counts.filter(F.col("k") > fair).select("cell", F.ceil(F.col("k") * 2 / fair).alias("salts"))
    salted = lines.withColumn("cell", cell).join(F.broadcast(crowded), "cell", "left").drop("cell")
    salted = salted.withColumn("salt", F.coalesce(F.pmod(F.xxhash64("doc"), F.col("salts")), F.lit(0)))
    key = ["h1", "h2", "salt"]
    run = Window.partitionBy(*key).orderBy(F.desc("doc"), "pos")
    upto, all_of_it = run.rowsBetween(Window.unboundedPreceding, 0), run.rowsBetween(Window.unboundedPreceding, Window.unboundedFollowing)
    before = F.lag("doc").over(run)
    out = salted.repartitionByRange(ranges, *key).withColumns({"first": before.isNull(), "fresh": (before.isNull() | (before != F.col("doc"))).cast("int"), "keeper": F.first("doc").over(upto)})
    return out.withColumn("holders", F.sum("fresh").over(all_of_it)).drop("fresh")


def drop_bitmaps(docs: DataFrame, doc_id: str = "doc_id", text: str = "text", min_chars: int = 20, min_docs: int = 3) -> DataFrame:
    """(doc, body, drop array<struct<first, last>>): for each row with repeated lines, the runs of lines to drop, in order.

    A key of at least min_chars code points held by at least min_docs documents keeps its lines in the
    largest document id alone.
    """
    with scratch(docs.sparkSession):
        return materialise(_drop_bitmaps(docs, doc_id, text, min_chars, min_docs), "bitmaps", keep=True)


def _drop_bitmaps(docs: DataFrame, doc_id: str, text: str, min_chars: int, min_docs: int) -> DataFrame:
    lines = materialise(occurrences(docs, doc_id, text, min_chars), "lines")  # texts are split and hashed once
    found = _runs(lines, int(docs.sparkSession.conf.get("spark.sql.shuffle.partitions")))
    found = materialise(found.filter(F.col("salts").isNotNull() | ((F.col("holders") >= min_docs) & (F.col("doc") < F.col("keeper")))).drop("salt"), "runs")
    salted = found.filter("salts is not null")
    common = salted.filter("first").groupBy("h1", "h2").agg(F.sum("holders").alias("holders"), F.max("keeper").alias("keeper")).filter(F.col("holders") >= min_docs)
    common = materialise(common.drop("holders"), "common")
    late = salted.drop("keeper").join(broadcast_if_small(common), ["h1", "h2"]).filter("doc < keeper")
    gone = found.filter("salts is null").select("doc", "body", "pos").union(late.select("doc", "body", "pos"))
    at = gone.groupBy("doc", "body").agg(F.array_sort(F.collect_set("pos")).alias("at"))
    starts, ends = "filter(at, (p, i) -> i = 0 or at[i - 1] < p - 1)", "filter(at, (p, i) -> i = size(at) - 1 or at[i + 1] > p + 1)"
    return at.select("doc", "body", F.expr(f"zip_with({starts}, {ends}, (a, b) -> struct(a as first, b as last))").alias("drop"))


def dedup_lines(docs: DataFrame, doc_id: str = "doc_id", text: str = "text", min_chars: int = 20, min_docs: int = 3) -> DataFrame:
    """(doc_id, text, n_lines, n_dropped, kept, drop) per row of docs: bitmaps applied to their texts."""
    maps = drop_bitmaps(docs, doc_id, text, min_chars, min_docs)
    own = docs.select(
        F.col(doc_id).alias("doc_id"), F.col(text).alias("text"),
        _doc_key(F.col(doc_id)).alias("doc"), F.xxhash64(F.col(text)).alias("body"),
    )
    return apply_bitmaps(own, maps)


def apply_bitmaps(own: DataFrame, maps: DataFrame) -> DataFrame:
    """Join bitmaps to rows that carry doc, body and text; adds n_lines, n_dropped, kept. What lies between dropped runs is sliced out whole."""
    joined = own.join(maps, ["doc", "body"], "left").withColumn("_lines", F.split(F.coalesce("text", F.lit("")), "\n", -1))
    stays = "transform(sequence(0, size(drop)), i -> struct(if(i = 0, 0, drop[i - 1].last + 1) as a, if(i = size(drop), size(_lines), drop[i].first) as b))"
    kept = F.expr(f"flatten(transform(filter({stays}, r -> r.b > r.a), r -> slice(_lines, r.a + 1, r.b - r.a)))")
    gone = F.expr("aggregate(drop, 0, (n, r) -> n + r.last - r.first + 1)")
    none = F.col("drop").isNull()
    return joined.withColumns({
        "n_lines": F.size("_lines").cast("long"), "n_dropped": F.when(none, 0).otherwise(gone).cast("long"),
        "kept": F.when(none, F.coalesce("text", F.lit(""))).otherwise(F.array_join(kept, "\n")),
    }).drop("doc", "body", "_lines")


def clean_documents(docs: DataFrame, **params) -> DataFrame:
    """docs with the dropped lines taken out of text and n_chars brought up to date; same columns."""
    maps = drop_bitmaps(docs, **params)
    rest = [c for c in docs.columns if c not in ("text", "n_chars")]
    keyed = docs.select(
        F.struct(F.lit(0).alias("_"), *rest).alias("row"), F.struct(*[c for c in docs.columns if c == "n_chars"], F.lit(0).alias("_")).alias("size"),
        "text", _doc_key(F.col("doc_id")).alias("doc"), F.xxhash64("text").alias("body"),
    )
    out = apply_bitmaps(keyed, maps)
    fresh = {"text": F.when(F.col("drop").isNull(), F.col("text")).otherwise(F.col("kept"))}
    if "n_chars" in docs.columns:
        fresh["n_chars"] = F.when(F.col("drop").isNull(), F.col("size.n_chars")).otherwise(F.length("kept")).cast(docs.schema["n_chars"].dataType)
    return out.select(*[fresh[c].alias(c) if c in fresh else F.col(f"row.`{c}`").alias(c) for c in docs.columns])


def line_dedup_query(docs: DataFrame) -> DataFrame:
    return dedup_lines(docs).select("doc_id", "n_lines", "n_dropped", F.sha2("kept", 256).alias("kept_sha256"))
