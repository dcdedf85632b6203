"""Uncertain datasets built from the given tables: tid, label, w and one distribution or map per attribute."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from pdftree.functions import pdfs
from pdftree.functions.portable import normal, rounded
from pdftree.plans.schema import UncertainSchema
from pdftree.sources.tables import load

#: The worked example's tuples, as class and (point, numerator, denominator).
EXAMPLE = (
    (1, "A", ((-1, 8, 11), (10, 3, 11))),
    (2, "A", ((-10, 1, 9), (-1, 8, 9))),
    (3, "A", ((-1, 5, 8), (1, 1, 8), (10, 2, 8))),
    (4, "B", ((-10, 5, 19), (-1, 1, 19), (1, 13, 19))),
    (5, "B", ((0, 1, 35), (1, 30, 35), (10, 4, 35))),
    (6, "B", ((-10, 3, 11), (1, 8, 11))),
)
EXAMPLE_SCHEMA = UncertainSchema(("v",))

LINE_ATTRS = ("chars", "words", "word_length", "vowels", "non_ascii", "digits")
LINES_SCHEMA = UncertainSchema(LINE_ATTRS)
PARTS_SCHEMA = UncertainSchema(("quantity", "price", "discount", "tax"))
PARTS_MIXED_SCHEMA = UncertainSchema(("quantity", "price", "discount", "tax"), ("flags",))
EVENTS_SCHEMA = UncertainSchema(("value", "second", "k"), ("kinds",))
ITEMS_SCHEMA = UncertainSchema(("quantity", "price", "discount", "tax"))


def example(spark: SparkSession) -> DataFrame:
    rows = []
    for tid, label, points in EXAMPLE:
        run, pts = 0.0, []
        for i, (x, num, den) in enumerate(points):
            run = 1.0 if i == len(points) - 1 else run + num / den
            pts.append((float(x), num / den, run))
        rows.append((tid, label, 1.0, ("sample", pts[0][0], pts[-1][0], None, None, pts)))
    return spark.createDataFrame(rows, f"tid bigint, label string, w double, v {pdfs.PDF}")


def line_features(docs: DataFrame, key: str, text: str) -> DataFrame:
    """(key, one column per line attribute) for every non-empty line."""
    lines = docs.select(key, F.explode(F.split(text, "\n")).alias("line")).filter(F.length(F.trim("line")) > 0)
    n = F.length("line")
    words = F.greatest(F.regexp_count("line", F.lit(r"[^ ]+")), F.lit(1))
    share = lambda cls: rounded(F.regexp_count("line", F.lit(cls)) / n, 4)
    return lines.select(
        key, n.cast("double").alias("chars"), words.cast("double").alias("words"), rounded(n / words, 4).alias("word_length"),
        share("[aeiouAEIOU]").alias("vowels"), share("[^\\x00-\\x7F]").alias("non_ascii"), share("[0-9]").alias("digits"),
    )


def samples_to_pdfs(rows: DataFrame, key: str, attrs: tuple[str, ...]) -> DataFrame:
    """(key, one distribution per attribute) from long rows: all attributes in one grouping, not one join each."""
    stacked = rows.select(key, F.inline(F.array(*[F.struct(F.lit(a).alias("attr"), F.col(a).cast("double").alias("x")) for a in attrs])))
    long = pdfs.pdf_from_samples(stacked, [key, "attr"], "x", "pdf")
    return long.groupBy(key).agg(*[F.max_by("pdf", F.when(F.col("attr") == a, 1)).alias(a) for a in attrs])


def documents_by_lines(spark: SparkSession, sf_dir: str, label: str = "lang") -> DataFrame:
    """Documents as distributions over their lines; label lang, or quality or toxic of the labels table."""
    docs = load(spark, sf_dir, "documents", "doc_id", "text", "lang")
    pdf = samples_to_pdfs(line_features(docs, "doc_id", "text"), "doc_id", LINE_ATTRS)
    names = docs.select("doc_id", F.col("lang").alias("label")) if label == "lang" else load(spark, sf_dir, "labels", "doc_id", label).select("doc_id", F.col(label).cast("string").alias("label"))
    return pdf.join(names, "doc_id").select(F.col("doc_id").alias("tid"), "label", F.lit(1.0).alias("w"), *LINE_ATTRS)


def benchmark_by_lines(spark: SparkSession, sf_dir: str) -> DataFrame:
    b = load(spark, sf_dir, "benchmark", "item_id", "text")
    return samples_to_pdfs(line_features(b, "item_id", "text"), "item_id", LINE_ATTRS).select(F.col("item_id").alias("tid"), F.lit(1.0).alias("w"), *LINE_ATTRS)


def item_columns(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Distinct line items with the four numbers; a row's key is all its columns, for (order, line) repeats."""
    return load(spark, sf_dir, "lineitem", "l_orderkey", "l_linenumber", "l_partkey", "l_suppkey", "l_quantity", "l_extendedprice", "l_discount", "l_tax", "l_returnflag", "l_linestatus")


def parts_by_items(spark: SparkSession, sf_dir: str, label: str = "p_type") -> DataFrame:
    """Parts as distributions over their line items."""
    li = load(spark, sf_dir, "lineitem", "l_partkey", "l_quantity", "l_extendedprice", "l_discount", "l_tax", "l_returnflag")
    rows = li.select(F.col("l_partkey").alias("tid"), F.col("l_quantity").alias("quantity"), F.col("l_extendedprice").alias("price"), F.col("l_discount").alias("discount"), F.col("l_tax").alias("tax"), "l_returnflag")
    numeric = samples_to_pdfs(rows, "tid", PARTS_SCHEMA.numeric)
    flags = pdfs.cat_pdf(rows, ["tid"], "l_returnflag", "flags")
    part = load(spark, sf_dir, "part", "p_partkey", label).select(F.col("p_partkey").alias("tid"), F.col(label).alias("label"))
    return numeric.join(flags, "tid").join(part, "tid").select("tid", "label", F.lit(1.0).alias("w"), *PARTS_MIXED_SCHEMA.attributes)


def users_by_events(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Users as distributions over their events and a map of event types; the label is planted on their mean value and commonest type."""
    ev = load(spark, sf_dir, "events", "ts", "user_id", "event_type", "value", "props")
    rows = ev.select(
        F.col("user_id").alias("tid"), F.round("value", 2).alias("value"), (F.unix_timestamp("ts") % 86400).cast("double").alias("second"),
        F.get_json_object("props", "$.k").cast("double").alias("k"), "event_type",
    )
    numeric = samples_to_pdfs(rows, "tid", EVENTS_SCHEMA.numeric)
    kinds = pdfs.cat_pdf(rows, ["tid"], "event_type", "kinds")
    planted = rows.groupBy("tid").agg(F.avg("value").alias("m"), F.avg("k").alias("mk"))
    label = F.concat(F.when(F.col("m") > 50, "hi").otherwise("lo"), F.when(F.col("mk") > 49.5, "+").otherwise("-"))
    return numeric.join(kinds, "tid").join(planted, "tid").select("tid", label.alias("label"), F.lit(1.0).alias("w"), *EVENTS_SCHEMA.attributes)


def planted_label(quantity: Column, price: Column, discount: Column, classes: int = 4) -> Column:
    """A class by bands of quantity and price, rotated by one where the discount is high; on values scaled to [0, 1]."""
    side = max(1, round(classes**0.5))
    cell = F.least(F.floor(quantity * side), F.lit(side - 1)) * ((classes + side - 1) // side) + F.least(F.floor(price * 1.3 * ((classes + side - 1) // side)), F.lit((classes + side - 1) // side - 1))
    return F.concat(F.lit("c"), ((cell + F.when(discount > 0.75, 1).otherwise(0)) % classes).cast("int").cast("string"))


def items(spark: SparkSession, sf_dir: str, every: int = 1, label: str = "planted", classes: int = 4, noise: float = 0.0, salt: str = "noise") -> DataFrame:
    """Line items as points (tid, label, w, q, p, d, t in raw units), each every-th by a hash of the key; noise perturbs after labelling."""
    li = item_columns(spark, sf_dir).dropDuplicates().withColumn("tid", F.xxhash64("l_orderkey", "l_linenumber", "l_partkey", "l_suppkey", "l_quantity", "l_extendedprice"))
    raw = li.select("tid", "l_returnflag", "l_linestatus", *[F.col(a).cast("double").alias(b) for a, b in (("l_quantity", "quantity"), ("l_extendedprice", "price"), ("l_discount", "discount"), ("l_tax", "tax"))])
    r = pdfs.attr_ranges(raw, list(ITEMS_SCHEMA.numeric))
    at = raw.filter(F.pmod(F.col("tid"), F.lit(every)) == 0).crossJoin(F.broadcast(r))
    scaled = lambda c: (F.col(c) - F.col(f"{c}_lo")) / F.col(f"{c}_range")
    name = planted_label(scaled("quantity"), scaled("price"), scaled("discount"), classes) if label == "planted" else F.col(label)
    shift = lambda c: F.col(c) + (normal("tid", salt=f"{salt}/{c}") * (noise / 4) * F.col(f"{c}_range") if noise else F.lit(0.0))
    return at.select("tid", name.alias("label"), F.lit(1.0).alias("w"), *[shift(c).alias(c) for c in ITEMS_SCHEMA.numeric], *[f"{c}_range" for c in ITEMS_SCHEMA.numeric])


def uncertain_items(points: DataFrame, w: float, s: int, kind: str = "gaussian", attrs: tuple[str, ...] = ITEMS_SCHEMA.numeric) -> DataFrame:
    """Points of items() with distributions of width w times the attribute's range; w of 0 keeps points. kind may be analytic or unbounded."""
    def pdf(c: str) -> Column:
        if w <= 0:
            return pdfs.point_pdf(c)
        width = F.lit(w) * F.col(f"{c}_range")
        return pdfs.grid_pdf(c, width, kind, s) if kind in ("gaussian", "uniform") else pdfs.analytic_pdf(c, width, "uniform" if kind == "analytic" else "unbounded")

    return points.select("tid", "label", "w", *[pdf(c).alias(c) for c in attrs])


def vectors(spark: SparkSession, sf_dir: str, dims: int, w: float = 0.1, s: int = 20) -> tuple[DataFrame, UncertainSchema]:
    """Embeddings' first dims components with Gaussian errors; the label is planted on the signs of two of them."""
    e = load(spark, sf_dir, "embeddings", "vec_id", "embedding")
    schema = UncertainSchema(tuple(f"d{i}" for i in range(dims)))
    x = e.select(F.col("vec_id").alias("tid"), *[F.col("embedding")[i].cast("double").alias(f"d{i}") for i in range(dims)])
    r = pdfs.attr_ranges(x, list(schema.numeric))
    label = F.concat(F.when(F.col("d0") > 0, "p").otherwise("n"), F.when(F.col(f"d{dims - 1}") > 0, "p").otherwise("n"))
    return x.crossJoin(F.broadcast(r)).select("tid", label.alias("label"), F.lit(1.0).alias("w"), *[pdfs.gaussian_pdf(c, w, s, F.col(f"{c}_range")).alias(c) for c in schema.numeric]), schema


ORDERS_SCHEMA = UncertainSchema(("total", "quantity", "price"), ("flags",))
CUSTOMERS_SCHEMA = UncertainSchema(("balance",), ("nation", "region"))
SPEAKERS_SCHEMA = UncertainSchema(("chars", "word_length"))
PAGES_SCHEMA = UncertainSchema(("run", "links"), ("suffix",))


def orders_by_items(spark: SparkSession, sf_dir: str, label: str = "o_orderstatus") -> DataFrame:
    """Orders: a certain total, distributions of quantity and price over their lines, a map of flags."""
    li = load(spark, sf_dir, "lineitem", "l_orderkey", "l_quantity", "l_extendedprice", "l_returnflag").select(F.col("l_orderkey").alias("tid"), F.col("l_quantity").alias("quantity"), F.col("l_extendedprice").alias("price"), "l_returnflag")
    o = load(spark, sf_dir, "orders", "o_orderkey", "o_totalprice", label).select(F.col("o_orderkey").alias("tid"), F.col(label).alias("label"), pdfs.point_pdf("o_totalprice").alias("total"))
    return o.join(samples_to_pdfs(li, "tid", ("quantity", "price")), "tid").join(pdfs.cat_pdf(li, ["tid"], "l_returnflag", "flags"), "tid").select("tid", "label", F.lit(1.0).alias("w"), *ORDERS_SCHEMA.attributes)


def customers(spark: SparkSession, sf_dir: str, error: float = 100.0) -> DataFrame:
    """Customers: balance with a maker's error, nation and region as certain categories."""
    c = load(spark, sf_dir, "customer", "c_custkey", "c_nationkey", "c_acctbal", "c_mktsegment")
    places = load(spark, sf_dir, "nation", "n_nationkey", "n_name", "n_regionkey").join(load(spark, sf_dir, "region", "r_regionkey", "r_name"), F.col("n_regionkey") == F.col("r_regionkey"))
    one = lambda c: F.create_map(F.col(c), F.lit(1.0))
    return c.join(F.broadcast(places), F.col("c_nationkey") == F.col("n_nationkey")).select(
        F.col("c_custkey").alias("tid"), F.col("c_mktsegment").alias("label"), F.lit(1.0).alias("w"), pdfs.calibration_pdf("c_acctbal", error).alias("balance"), one("n_name").alias("nation"), one("r_name").alias("region"))


def speakers(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Speakers (conversation and role) as distributions over their turns; the label is the role."""
    c = load(spark, sf_dir, "conversations", "conv_id", "role", "text").filter(F.length("text") > 0)
    rows = c.select(F.xxhash64("conv_id", "role").alias("tid"), "role", F.length("text").cast("double").alias("chars"), F.round(F.length("text") / F.greatest(F.regexp_count("text", F.lit(r"[^ ]+")), F.lit(1)), 4).alias("word_length"))
    return samples_to_pdfs(rows, "tid", SPEAKERS_SCHEMA.numeric).join(rows.select("tid", F.col("role").alias("label")).distinct(), "tid").select("tid", "label", F.lit(1.0).alias("w"), *SPEAKERS_SCHEMA.numeric)


def pages(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Pages: distribution of the lengths of text between tags, number of links, host suffix; the label is the path's language code."""
    p = load(spark, sf_dir, "pages", "page_id", "url", "html")
    text = F.filter(F.split("html", "<[^>]*>"), lambda t: F.length(F.trim(t)) > 0)
    base = p.select(F.col("page_id").alias("tid"), F.regexp_extract("url", r"//[^/]+/([a-z]{2})/", 1).alias("label"), F.regexp_count("html", F.lit("<a ")).alias("links"), F.regexp_extract("url", r"//[^/]+\.([a-z]+)[:/]", 1).alias("suffix"), F.transform(text, F.length).alias("runs"))
    runs = samples_to_pdfs(base.select("tid", F.explode("runs").alias("run")), "tid", ("run",))
    return base.join(runs, "tid").select("tid", "label", F.lit(1.0).alias("w"), "run", pdfs.point_pdf("links").alias("links"), F.create_map("suffix", F.lit(1.0)).alias("suffix"))


PRICED_SCHEMA = UncertainSchema(("total", "day"))


def priced_centres(spark: SparkSession, sf_dir: str) -> DataFrame:
    """All orders: total price and day as numbers, with their ranges; the class is planted on bands of both.

    Orders equal in both are one tuple (tid: the least key) with their number as weight, merged before any distribution is made: class masses are sums, so no result changes.
    """
    o = load(spark, sf_dir, "orders", "o_orderkey", "o_totalprice", "o_orderdate")
    each = o.select(F.col("o_orderkey").alias("tid"), F.col("o_totalprice").cast("double").alias("total"), F.datediff(F.col("o_orderdate").cast("date"), F.lit("1992-01-01").cast("date")).cast("double").alias("day"))
    raw = each.groupBy("total", "day").agg(F.min("tid").alias("tid"), F.count("*").cast("double").alias("w"))
    at = raw.crossJoin(F.broadcast(pdfs.attr_ranges(each, ["total", "day"])))
    scaled = lambda c: (F.col(c) - F.col(f"{c}_lo")) / F.col(f"{c}_range")
    label = planted_label(scaled("total"), scaled("day"), scaled("total"))
    return at.select("tid", label.alias("label"), "w", *PRICED_SCHEMA.numeric, *[f"{c}_range" for c in PRICED_SCHEMA.numeric])


def priced_orders(spark: SparkSession, sf_dir: str, w: float = 0.1, s: int = 100, kind: str = "gaussian") -> DataFrame:
    """priced_centres with errors of width w times their ranges, s points each."""
    make = pdfs.gaussian_pdf if kind == "gaussian" else pdfs.uniform_pdf
    return priced_centres(spark, sf_dir).select("tid", "label", "w", *[make(c, w, s, F.col(f"{c}_range")).alias(c) for c in PRICED_SCHEMA.numeric])


def priced_shapes(spark: SparkSession, sf_dir: str, w: float = 0.1, s: int = 100, kind: str = "gaussian") -> list:
    """The (offsets, shares) of priced_orders' distributions around the numbers of priced_centres, one for each attribute."""
    import numpy as np

    o = load(spark, sf_dir, "orders", F.col("o_totalprice").cast("double").alias("total"), F.datediff(F.col("o_orderdate").cast("date"), F.lit("1992-01-01").cast("date")).cast("double").alias("day"))
    r, g = pdfs.attr_ranges(o, list(PRICED_SCHEMA.numeric)).first(), np.array(pdfs.grid_shares(kind, s))
    return [(w * r[f"{c}_range"] * g[:, 0], g[:, 1]) for c in PRICED_SCHEMA.numeric]
