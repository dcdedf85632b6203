"""Exact Jaccard similarity join on word 5-shingle sets, filtered under several global token orders.

1. One pass names each set by a 64-bit signature (equal sets collapse to one node), takes min-hashes and a parity bitmap, and adds
   every shingle to a fixed-size count table; buckets far above the mean mark heavy shingles.
2. Nodes whose min-hashes mostly agree with those of one member of their group are verified and merged, so that a large
   family of near copies is one component before any pair is formed.
3. Under each of the first (joined) of several token orders (heavy shingles last, the rest by a hash of that order) a set emits its
   prefix. Token groups that lie in one component are dropped. With prefixes p, sizes n and the required overlap r, at least
   min(r - n_x + p_x, r - n_y + p_y) prefix tokens are shared by any pair that qualifies, under *every* order.
4. Each node is verified against the anchor (the most typical member) of its token groups, one row an input row at most.
5. Groups of at most most_paired rows give pairs, filtered by size, prefix tokens shared under every order and parity bitmaps.
   Larger groups are never joined with themselves. Their members are described by the tokens in which they differ from the
   group's anchor c: a set x that is not linked with c and any partner y of x differ from c in a common token, since
   |x ^ y| = |x ^ c| + |y ^ c| - 2 |(x ^ c) & (y ^ c)| and x is farther from c than a partner may be from x. These differences
   are joined on prefixes of their own, in an order that puts tokens outside c first: they are rare, whatever the size of the family.
6. Pairs must also share enough prefix tokens under the orders that were not joined; those left are verified on the whole sets,
   and components are closed over all links.

No pair between different components that qualifies is lost; pairs inside a component are not listed. A window over a token
group only holds light shingles, whose groups the count table bounds; heavy groups are summed before the shuffle and joined back.

Defined results: null or empty text has the empty set, is its own component; a null id counts as larger than
any id; rows repeating an id keep their own sets; extra columns are left alone.
"""

from __future__ import annotations

import zlib
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from pdftree.llm.common import broadcast_if_small, materialise, scratch
from pdftree.llm.components import components
from pdftree.llm.shingles import U, farthest, is_heavy, mix, order_key, parities, prefix, prefix_length, shingle_set, signature

SKETCH = "doc_id bigint, n bigint, sig bigint, mins array<bigint>, odd array<bigint>, part int, counts binary"
#: Numbers of a parity bitmap.
ODD = 4
#: Earlier lists that a row of differences names (fewer repeats of a pair with more, the same pairs with any).
BEFORE = 32
#: The count table travels in this many parts.
PARTS = 16
#: Bins of the counts that rule out pairs before their sets are fetched.
BINS = 128


def _sketches(bits: int, hashes: int):
    names = [c.split()[0] for c in SKETCH.split(", ")]

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        table = np.zeros(1 << bits, np.int64)
        for batch in batches:
            ids, n, sig, mins, odd = batch.column(0), [], [], [], []
            for text in batch.column(1):
                s = shingle_set(text.as_py())
                n.append(len(s))
                sig.append(signature(s))
                mins.append([int(order_key(s, 1000 + i).min().view(np.int64)) for i in range(hashes)] if len(s) else [])
                odd.append(parities(s, ODD))
                np.add.at(table, (s >> U(64 - bits)).astype(np.int64), 1)
            rows, longs = len(n), pa.list_(pa.int64())
            yield pa.RecordBatch.from_arrays(
                [ids.cast(pa.int64()), pa.array(n, pa.int64()), pa.array(sig, pa.int64()), pa.array(mins, longs), pa.array(odd, longs), pa.nulls(rows, pa.int32()), pa.nulls(rows, pa.binary())],
                names=names,
            )
        if table.any():
            blobs = [zlib.compress(part.astype(np.uint32).tobytes(), 1) for part in np.split(table, PARTS)]
            null, nulls = pa.nulls(PARTS, pa.int64()), pa.nulls(PARTS, pa.list_(pa.int64()))
            yield pa.RecordBatch.from_arrays([null, null, null, nulls, nulls, pa.array(range(PARTS), pa.int32()), pa.array(blobs, pa.binary())], names=names)

    return run


def _sum_parts(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """Adds up count tables as they stream by; memory holds one table."""
    total: dict[int, np.ndarray] = {}
    for batch in batches:
        for part, blob in zip(batch.column(0).to_pylist(), batch.column(1).to_pylist(), strict=True):
            counts = np.frombuffer(zlib.decompress(blob), np.uint32).astype(np.int64)
            total[part] = total.get(part, 0) + counts
    for part, counts in total.items():
        yield pa.RecordBatch.from_arrays([pa.array([part], pa.int32()), pa.array([zlib.compress(counts.tobytes(), 1)], pa.binary())], names=["part", "counts"])


def heavy_buckets(parts: DataFrame, bits: int, floor: int) -> np.ndarray:
    """Which buckets hold far more shingles than the mean; the table has a fixed size whatever the corpus."""
    summed = parts.repartition(PARTS, "part").mapInArrow(_sum_parts, "part int, counts binary").collect()
    table = np.zeros(1 << bits, np.int64)
    width = (1 << bits) // PARTS
    for row in summed:
        table[row.part * width : (row.part + 1) * width] = np.frombuffer(zlib.decompress(row.counts), np.int64)
    return table > table.mean() + 6 * np.sqrt(table.mean()) + floor


def _packed_flags(heavy: np.ndarray) -> bytes:
    return zlib.compress(np.packbits(heavy.astype(np.uint8)).tobytes())


def _unpacked_flags(blob: bytes, bits: int) -> np.ndarray:
    return np.unpackbits(np.frombuffer(zlib.decompress(blob), np.uint8))[: 1 << bits]


PREFIXES = "o tinyint, token bigint, heavy boolean, node bigint, n int"


def _prefixes(flags: bytes, bits: int, orders: tuple[int, ...], percent: int):
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        heavy = _unpacked_flags(flags, bits)
        for batch in batches:
            sets = [s for s in (shingle_set(x.as_py()) for x in batch.column(0)) if len(s)]
            if not sets:
                continue
            node = np.array([signature(s) for s in sets], np.int64)
            n = np.array([len(s) for s in sets], np.int32)
            for o in orders:
                tokens = [prefix(s, o, heavy, bits, percent) for s in sets]
                at = np.repeat(np.arange(len(sets)), [len(x) for x in tokens])
                token = np.concatenate(tokens)
                yield pa.RecordBatch.from_arrays(
                    [pa.array(np.full(len(at), o, np.int8)), pa.array(token.view(np.int64)), pa.array(is_heavy(token, heavy, bits)), pa.array(node[at]), pa.array(n[at])],
                    names=["o", "token", "heavy", "node", "n"],
                )

    return run


DIFFERENCES = "c bigint, token bigint, node bigint, n int, comp bigint, apart int, pos int"


def _differences(flags: bytes, bits: int, percent: int):
    """(c, node, n, comp, tokens of the node, tokens of c) to the first tokens in which node and c differ, those outside c first."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        heavy = _unpacked_flags(flags, bits)
        for batch in batches:
            rows, found = [], []
            for r, (x, y) in enumerate(zip(batch.column(4), batch.column(5), strict=True)):
                x, y = np.frombuffer(x.as_buffer(), U), np.frombuffer(y.as_buffer(), U)
                own, lost = np.setdiff1d(x, y, assume_unique=True), np.setdiff1d(y, x, assume_unique=True)
                own = own[np.lexsort((mix(own), is_heavy(own, heavy, bits)))]
                lost = lost[np.argsort(mix(lost))]
                first = np.concatenate([own, lost])[: farthest(len(x), percent) + 1]
                rows.append((r, len(own) + len(lost), len(first)))
                found.append(first)
            if not rows:
                continue
            at = np.repeat([r[0] for r in rows], [r[2] for r in rows])
            take = pa.array(at)
            yield pa.RecordBatch.from_arrays(
                [
                    batch.column(0).take(take), pa.array(np.concatenate(found).view(np.int64)), batch.column(1).take(take), batch.column(2).take(take), batch.column(3).take(take),
                    pa.array(np.array([r[1] for r in rows], np.int32)[at]), pa.array(np.concatenate([np.arange(r[2], dtype=np.int32) for r in rows])),
                ],
                names=[c.split()[0] for c in DIFFERENCES.split(", ")],
            )

    return run


SETS = "node bigint, spread binary, others array<binary>, tokens binary"


def _whole_sets(flags: bytes, bits: int, others: tuple[int, ...], percent: int):
    """Sets with what rules out pairs before whole sets meet: counts in BINS bins, and the prefixes under the orders that are not joined."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        heavy = _unpacked_flags(flags, bits)
        for batch in batches:
            sets = [shingle_set(x.as_py()) for x in batch.column(0)]
            spread = [np.bincount((s & U(BINS - 1)).astype(np.int64), minlength=BINS).astype(np.uint32).tobytes() for s in sets]
            first = [[np.sort(prefix(s, o, heavy, bits, percent)).tobytes() if len(s) else b"" for o in others] for s in sets]
            yield pa.RecordBatch.from_arrays(
                [pa.array([signature(s) for s in sets], pa.int64()), pa.array(spread, pa.binary()), pa.array(first, pa.list_(pa.binary())), pa.array([s.tobytes() for s in sets], pa.binary())],
                names=[c.split()[0] for c in SETS.split(", ")],
            )

    return run


def _shared(x: bytes, y: bytes) -> int:
    return len(np.intersect1d(np.frombuffer(x, U), np.frombuffer(y, U), assume_unique=True))


def _close(percent: int):
    """Pairs of (spread, prefixes) that may qualify: their tokens, counted in BINS bins, do not differ by more than the sets may, and
    they share enough prefix tokens under every order given."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            ok = []
            for x, y in zip(batch.column(2).to_pylist(), batch.column(3).to_pylist(), strict=True):
                p, q = (np.frombuffer(v["spread"], np.uint32).astype(np.int64) for v in (x, y))
                m, n = int(p.sum()), int(q.sum())
                near = (100 + percent) * np.abs(p - q).sum() <= (100 - percent) * (m + n)
                least = -(-percent * (m + n) // (100 + percent)) + min(prefix_length(v, percent) - v for v in (m, n))
                ok.append(bool(near) and all(_shared(f, g) >= least for f, g in zip(x["others"], y["others"], strict=True)))
            yield pa.RecordBatch.from_arrays([batch.column(0), batch.column(1)], names=["a", "b"]).filter(pa.array(ok, pa.bool_()))

    return run


def _verify(percent: int):
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            ok = []
            for x, y in zip(batch.column(2), batch.column(3), strict=True):
                both = _shared(x.as_buffer(), y.as_buffer())
                ok.append(100 * both >= percent * (x.as_buffer().size // 8 + y.as_buffer().size // 8 - both))
            yield pa.RecordBatch.from_arrays([batch.column(0), batch.column(1)], names=["a", "b"]).filter(pa.array(ok, pa.bool_()))

    return run


class JaccardJoin:
    """The stages of the join over docs(doc_id, text)."""

    def __init__(self, docs: DataFrame, percent: int = 80, orders: int = 3, bits: int = 20, hashes: int = 8, floor: int = 32, most_paired: int = 512, joined: int = 2):
        self.others = tuple(range(joined, orders))
        self.percent, self.orders, self.bits, self.hashes, self.floor, self.most_paired = percent, min(orders, joined), bits, hashes, floor, most_paired
        self.docs = docs.select(F.col("doc_id").cast("long").alias("doc_id"), F.col("text").cast("string").alias("text"))

    def run(self) -> DataFrame:
        """(doc_id, n_shingles, component_id) per row of docs."""
        with scratch(self.docs.sparkSession):
            return materialise(self._run(), "jaccard", keep=True)

    def _run(self) -> DataFrame:
        sketch = materialise(self.docs.mapInArrow(_sketches(self.bits, self.hashes), SKETCH), "sketch")
        rows = sketch.filter("part is null").select("doc_id", "n", "sig", "mins", "odd")
        self.flags = _packed_flags(heavy_buckets(sketch.filter("part is not null").select("part", "counts"), self.bits, self.floor))
        # One row a set; a document of the smallest id stands for all.
        self.nodes = materialise(
            rows.filter("n > 0").groupBy(F.col("sig").alias("node"))
            .agg(F.first("n").cast("int").alias("n"), F.min("doc_id").alias("first_id"), F.first("mins").alias("mins"), *[F.first(F.col("odd")[i]).alias(f"odd{i}") for i in range(ODD)]), "nodes"
        )
        near, roots = self._families(self.nodes)
        meetings = self._described(self._meetings(roots))
        likely = materialise(self._anchored_pairs(meetings), "likely")
        links = near.union(materialise(self._verified(likely), "links"))
        meetings = materialise(self._spanning(meetings.drop("comp"), materialise(components(links), "families")), "rest")
        few = self._paired(meetings)
        many = self._apart(meetings)
        rest = few.union(many).distinct().join(likely, ["a", "b"], "left_anti")
        links = links.union(materialise(self._verified(rest), "links"))
        roots = components(links)
        named = self.nodes.select("node", "first_id").join(roots, "node", "left").select("node", "first_id", F.coalesce("root", "node").alias("root"))
        least = named.groupBy("root").agg(F.min("first_id").alias("component_id"))
        ids = named.join(least, "root").select(F.col("node").alias("sig"), "component_id")
        return rows.join(ids, "sig", "left").select(
            "doc_id", F.col("n").alias("n_shingles"), F.when(F.col("n") > 0, F.col("component_id")).otherwise(F.col("doc_id")).alias("component_id")
        )

    def _families(self, nodes: DataFrame, turns: int = 2) -> tuple[DataFrame, DataFrame]:
        """(links, components) found by verifying, in each min-hash group, one member a component against one of another.

        In a family of near copies a member that is too far from the anchor of one turn is mostly near enough to that of the next.
        """
        # Sets of like size meet: a passage of many documents would else group short texts that are all passage with long ones.
        band = F.floor(F.log(F.col("n").cast("double")) / F.log(F.lit(100 / self.percent)) * 2)
        mins = nodes.select("node", F.posexplode("mins").alias("i", "value"), band.alias("band"))
        group = ["i", "value", "band"]
        sizes = materialise(mins.groupBy(*group).agg(F.count("*").alias("k")).filter("k > 1"), "sizes")
        met = materialise(mins.join(sizes, group).drop("k").withColumn("comp", F.col("node")), "met")
        links, roots = None, None
        for turn in range(turns):
            if roots is not None:
                met = materialise(met.drop("comp").join(broadcast_if_small(roots), "node", "left").withColumn("comp", F.coalesce("root", "node")).drop("root"), "met")
            rank = F.struct(F.xxhash64("node", F.lit(turn)).alias("r"), "node", "comp")
            members = materialise(met.groupBy(*group, "comp").agg(F.min(rank)["node"].alias("node")), "members")
            anchors = materialise(
                members.groupBy(*group).agg(F.count("*").alias("k"), F.min(rank).alias("best")).filter("k > 1").select(*group, F.col("best.node").alias("a"), F.col("best.comp").alias("ca")), "anchors"
            )
            pairs = (
                members.join(anchors, group).filter("comp <> ca").groupBy("a", F.col("node").alias("b")).count()
                .filter(F.col("count") * 8 >= 3 * self.hashes).select("a", "b")
            )
            found = materialise(self._verified(pairs), "links")
            links = found if links is None else links.union(found)
            roots = materialise(components(links), "families")
        return links, roots

    # --- token groups -------------------------------------------------------------------------------------------

    @staticmethod
    def _with_group(rows: DataFrame, found: dict[str, Column]) -> DataFrame:
        """rows (materialised) with aggregates of their token groups: by a window where the count table bounds the group, by sums joined back elsewhere."""
        key = ["o", "token"]
        light = rows.filter("not heavy").withColumns({k: v.over(Window.partitionBy(*key)) for k, v in found.items()})
        sums = materialise(rows.filter("heavy").groupBy(*key).agg(*[v.alias(k) for k, v in found.items()]), "heavy")
        return light.unionByName(rows.filter("heavy").join(broadcast_if_small(sums), key).select(*light.columns))

    def _spanning(self, rows: DataFrame, roots: DataFrame) -> DataFrame:
        """rows with their components and the size of their token group, without groups that lie in one component."""
        named = rows.drop("size").join(broadcast_if_small(roots), "node", "left").withColumn("comp", F.coalesce("root", "node")).drop("root")
        named = materialise(named, "named")
        return self._with_group(named, {"lo": F.min("comp"), "hi": F.max("comp"), "size": F.count("*")}).filter("lo <> hi").drop("lo", "hi")

    def _meetings(self, roots: DataFrame) -> DataFrame:
        """Prefix rows of token groups that span components, one a set."""
        rows = self.docs.select("text").mapInArrow(_prefixes(self.flags, self.bits, tuple(range(self.orders)), self.percent), PREFIXES)
        # A heavy group would fill one task: its rows part ways by node and all stay for the counts that follow.
        rows = rows.withColumn("way", F.when(F.col("heavy"), F.col("node")))
        group = Window.partitionBy("o", "token", "way")
        met = rows.withColumns({"lo": F.min("node").over(group), "hi": F.max("node").over(group)}).filter("heavy or lo <> hi")
        met = met.groupBy("o", "token", "way", "heavy", "node", "n").agg(F.lit(0).alias("size")).drop("way")
        return materialise(self._spanning(materialise(met, "emitted"), roots), "meetings")

    def _described(self, rows: DataFrame) -> DataFrame:
        """rows with their node's parity bitmap, typical (the mean size of its token groups, over its whole size) and left (how many
        prefix tokens it has in rows under the order that leaves it fewest: it cannot share more with a node of another component)."""
        per_node = rows.groupBy("node").agg((F.sum("size") / F.first("n")).alias("typical"), *[F.count_if(F.col("o") == o).cast("int").alias(f"left{o}") for o in range(self.orders)])
        left = [F.col(f"left{o}") for o in range(self.orders)]
        per_node = per_node.select("node", "typical", (F.least(*left) if self.orders > 1 else left[0]).alias("left")).filter("left > 0")
        per_node = materialise(per_node.join(self.nodes.select("node", *[f"odd{i}" for i in range(ODD)]), "node"), "described")
        return materialise(rows.join(broadcast_if_small(per_node), "node"), "meetings")

    # --- pairs --------------------------------------------------------------------------------------------------

    @staticmethod
    def _side(name: str) -> list[Column]:
        return [F.col("node").alias(name), *[F.col(c).alias(f"{c}_{name}") for c in ("n", "comp", "left", *[f"odd{i}" for i in range(ODD)])]]

    def _anchored_pairs(self, rows: DataFrame) -> DataFrame:
        """(a, b): each node with the most typical member of its token groups, if that is of another component.

        The most typical node shares most of its prefix with most others: in a family of near copies, the one they were made from.
        What these pairs join need not be compared further. One row an input row at most is made.
        """
        met = self._with_group(rows, {"best": F.max(F.struct("typical", "node", "n", "comp", "left", *[f"odd{i}" for i in range(ODD)]))})
        best = [F.col("best.node").alias("b"), *[F.col(f"best.{c}").alias(f"{c}_b") for c in ("n", "comp", "left", *[f"odd{i}" for i in range(ODD)])]]
        met = met.select("o", *self._side("a"), *best).filter(F.expr("comp_a <> comp_b") & self._may_meet())
        return self._enough(met).select(F.least("a", "b").alias("a"), F.greatest("a", "b").alias("b")).distinct()

    def _paired(self, rows: DataFrame) -> DataFrame:
        """(a, b): pairs of different components in groups of at most most_paired rows that may share enough prefix tokens under every order."""
        large = materialise(rows.filter(F.col("size") > self.most_paired).groupBy("node").agg(*[F.count_if(F.col("o") == o).cast("int").alias(f"large{o}") for o in range(self.orders)]), "large")
        few = rows.filter(F.col("size") <= self.most_paired)
        side = lambda name: few.select("o", "token", *self._side(name))
        met = side("a").join(side("b"), ["o", "token"]).filter(F.expr("a < b and comp_a <> comp_b") & self._may_meet())
        return self._enough(met, large)

    def _apart(self, rows: DataFrame) -> DataFrame:
        """(a, b): pairs of different components in larger groups, found by a common token in which both differ from the group's anchor."""
        large = rows.filter((F.col("size") > self.most_paired) & (F.col("o") == 0))  # a pair that qualifies meets under any order
        large = self._with_group(materialise(large, "large"), {"best": F.max(F.struct("typical", "node"))}).withColumn("c", F.col("best.node"))
        members = materialise(large.filter("c <> node").select("c", "node", "n", "comp").distinct(), "members")
        wanted = materialise(members.select(F.explode(F.array("c", "node")).alias("node")).distinct().join(self.nodes.select("node", "first_id"), "node"), "wanted")
        sets = self._sets_of(wanted).select("node", "tokens")
        anchors = materialise(members.select("c").distinct().join(sets.withColumnsRenamed({"node": "c", "tokens": "centre"}), "c"), "anchors")
        both = members.join(sets, "node").join(broadcast_if_small(anchors), "c").select("c", "node", "n", "comp", "tokens", "centre")
        parts = both.select("c", "node", "n", "comp", "tokens", "centre").mapInArrow(_differences(self.flags, self.bits, self.percent), DIFFERENCES)
        parts = materialise(parts, "differences")
        # Tokens of the same members (the shingles of one edit) would bring their pairs once each: they become one list, each member at
        # its first place in it. A row also names some lists before it: a pair that shares one of these has met there already.
        spans = parts.groupBy("c", "token").agg(F.min("comp").alias("lo"), F.max("comp").alias("hi"), F.bit_xor(F.xxhash64("node")).alias("mixed"), F.count("*").alias("size"))
        spans = spans.filter("lo <> hi").select("c", "token", F.xxhash64("mixed", "size").alias("list"))
        parts = parts.join(spans, ["c", "token"]).groupBy("c", "list", "node", "n", "comp", "apart").agg(F.min("pos").alias("pos"))
        parts = materialise(parts.join(self.nodes.select("node", *[f"odd{i}" for i in range(ODD)]), "node").withColumn("left", F.col("n")), "differences")
        parts = parts.withColumn("before", F.collect_list("list").over(Window.partitionBy("c", "node").orderBy("pos").rowsBetween(-BEFORE, -1)))
        key = ["c", "list"]
        side = lambda name: parts.select(*key, *self._side(name), *[F.col(c).alias(f"{c}_{name}") for c in ("apart", "pos", "before")])
        p = self.percent
        # The first token that a pair shares has the rest of what it must share behind it, on both sides.
        shared = F.expr(f"greatest(1, ((apart_a + apart_b) * {100 + p} - {100 - p} * (n_a + n_b) + {2 * (100 + p) - 1}) div {2 * (100 + p)})")
        met = side("a").join(side("b"), key).filter(
            F.expr("comp_a <> comp_b and (apart_a < apart_b or apart_a = apart_b and a < b)") & (F.col("pos_a") + shared <= F.col("apart_a")) & (F.col("pos_b") + shared <= F.col("apart_b"))
            & (F.lit(100 + p) * (F.col("apart_b") - F.col("apart_a")) <= F.lit(100 - p) * (F.col("n_a") + F.col("n_b"))) & self._near()
            & ~F.arrays_overlap("before_a", "before_b")
        )
        return met.select(F.least("a", "b").alias("a"), F.greatest("a", "b").alias("b")).distinct()

    def _least_shared(self) -> Column:
        """Prefix tokens that a qualifying pair of sizes n_a and n_b shares at least."""
        p = self.percent
        need = F.ceil(F.lit(p) * (F.col("n_a") + F.col("n_b")) / F.lit(100 + p) - F.lit(1e-9))
        short = lambda n: 1 - F.floor((F.lit(p) * F.col(n) + 99) / 100)  # noqa: E731  prefix length less n
        return need + F.least(short("n_a"), short("n_b"))

    def _near(self) -> Column:
        """Sizes and parities do not differ by more than those of a qualifying pair may."""
        p = self.percent
        apart = sum(F.bit_count(F.col(f"odd{i}_a").bitwiseXOR(F.col(f"odd{i}_b"))) for i in range(ODD))
        return F.expr(f"100 * least(n_a, n_b) >= {p} * greatest(n_a, n_b)") & (F.lit(100 + p) * apart <= F.lit(100 - p) * (F.col("n_a") + F.col("n_b")))

    def _may_meet(self) -> Column:
        """Sets are near enough by size and parity, and both have enough prefix tokens left to share."""
        return self._near() & (F.least("left_a", "left_b") >= self._least_shared())

    def _enough(self, met: DataFrame, large: DataFrame | None = None) -> DataFrame:
        """(a, b) of meetings (o, a, b, n_a, n_b) that are enough under every order; large has, by node and order, meetings that met leaves out."""
        shared = met.groupBy("a", "b").agg(
            F.first("n_a").alias("n_a"), F.first("n_b").alias("n_b"), *[F.count_if(F.col("o") == o).alias(f"shared{o}") for o in range(self.orders)]
        )
        more = [F.lit(0)] * self.orders
        if large is not None:
            for side in ("a", "b"):
                shared = shared.join(large.select(F.col("node").alias(side), *[F.col(f"large{o}").alias(f"large{o}_{side}") for o in range(self.orders)]), side, "left")
            more = [F.coalesce(F.least(f"large{o}_a", f"large{o}_b") * (F.col(f"large{o}_a").isNotNull() & F.col(f"large{o}_b").isNotNull()).cast("int"), F.lit(0)) for o in range(self.orders)]
        for o in range(self.orders):
            shared = shared.filter(F.col(f"shared{o}") + more[o] >= self._least_shared())
        return shared.select("a", "b")

    # --- verification -------------------------------------------------------------------------------------------

    def _texts_of(self, wanted: DataFrame) -> DataFrame:
        """Texts of wanted(node, first_id); a repeated id brings texts that nobody asked for."""
        few = broadcast_if_small(wanted.select("first_id").distinct())
        return self.docs.join(few, F.col("doc_id").eqNullSafe(F.col("first_id")), "left_semi").select("text")

    def _sets_of(self, wanted: DataFrame) -> DataFrame:
        """(node, spread, others, tokens) of wanted(node, first_id) and of sets that share an id with them."""
        return materialise(self._texts_of(wanted).mapInArrow(_whole_sets(self.flags, self.bits, self.others, self.percent), SETS).dropDuplicates(["node"]), "sets")

    def _verified(self, pairs: DataFrame) -> DataFrame:
        """The pairs whose whole sets reach the threshold."""
        pairs = materialise(pairs, "pairs")
        wanted = materialise(pairs.select(F.explode(F.array("a", "b")).alias("node")).distinct().join(self.nodes.select("node", "first_id"), "node"), "wanted")
        sets = self._sets_of(wanted)  # the joins with the pairs leave out sets that nobody asked for
        with_both = lambda pairs, c: (
            pairs.join(sets.select(F.col("node").alias("a"), c.alias("ta")), "a").join(sets.select(F.col("node").alias("b"), c.alias("tb")), "b")
            .select("a", "b", "ta", "tb")
        )
        near = materialise(with_both(pairs, F.struct("spread", "others")).mapInArrow(_close(self.percent), "a bigint, b bigint"), "near")
        return with_both(near, F.col("tokens")).mapInArrow(_verify(self.percent), "a bigint, b bigint")


def jaccard_components(docs: DataFrame, percent: int = 80, orders: int = 3, **params) -> DataFrame:
    """(doc_id, n_shingles, component_id) of every row of docs."""
    return JaccardJoin(docs, percent, orders, **params).run()


def first_of_each(docs: DataFrame, **params) -> DataFrame:
    """docs without those that are linked, directly or not, with a document of smaller id.

    Rows repeating the id of the document that stays also stay if they belong to its group.
    """
    groups = jaccard_components(docs, **params)
    gone = groups.filter(F.col("component_id") < F.coalesce("doc_id", F.lit(2**63 - 1))).select("doc_id").distinct()
    return docs.join(gone, docs["doc_id"].eqNullSafe(gone["doc_id"]), "left_anti")
