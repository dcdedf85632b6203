"""Token totals by source, language and tokenizer version, kept up to date by signed changes.

A change row is (source, lang, tokenizer_version, docs, tokens, chars) with a sign: inserts add, deletes subtract, a revised
count is a delete of the old and an insert of the new. A batch is summed to one row a key and written under its
name; the write's success marker is the commit. Committing a name again does nothing, and a write that broke off has
no marker, is not read, and is written anew. Totals are sums of committed batches; compaction folds them into
one snapshot that remembers their names.

Defined results: null text has no tokens and counts as a document; null sources and languages are keys of their own;
repeated rows count each; keys whose totals are all zero again stay out of the totals.
"""

from __future__ import annotations

from collections.abc import Iterator

import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from pdftree.llm.common import materialise
from pdftree.llm.packing import BytePairTokenizer

KEYS = ["source", "lang", "tokenizer_version"]
MEASURES = ["docs", "tokens", "chars"]
CHANGE = "source string, lang string, tokenizer_version string, docs bigint, tokens bigint, chars bigint"


def _tokens(path: str):
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        tokenizer = BytePairTokenizer(path)
        for batch in batches:
            n = [tokenizer.count(t.as_py() or "") for t in batch.column(0)]
            yield pa.RecordBatch.from_arrays([*batch.columns[1:], pa.array(n, pa.int64())], names=["doc_id", "source", "lang", "chars", "tokens"])

    return run


def counted(docs: DataFrame, version: str, tokenizer_path: str | None = None) -> DataFrame:
    """(doc_id, source, lang, tokenizer_version, tokens, chars) per row. Without a path tokens are runs of non-white characters."""
    base = docs.select(F.col("text").cast("string").alias("text"), F.col("doc_id").cast("long").alias("doc_id"), F.col("source").cast("string").alias("source"), F.col("lang").cast("string").alias("lang"), F.coalesce(F.length("text"), F.lit(0)).cast("long").alias("chars"))
    if tokenizer_path:
        rows = base.mapInArrow(_tokens(tokenizer_path), "doc_id bigint, source string, lang string, chars bigint, tokens bigint")
    else:
        rows = base.withColumn("tokens", F.coalesce(F.regexp_count("text", F.lit(r"[^\x20\x09-\x0D]+")), F.lit(0)).cast("long"))
    return rows.select("doc_id", "source", "lang", F.lit(version).alias("tokenizer_version"), "tokens", "chars")


def signed(rows: DataFrame, sign: int) -> DataFrame:
    """Change rows that insert (1) or delete (-1) counted documents."""
    return rows.select(*KEYS, F.lit(sign).cast("long").alias("docs"), (F.col("tokens") * sign).alias("tokens"), (F.col("chars") * sign).alias("chars"))


def differences(old: DataFrame, new: DataFrame) -> DataFrame:
    """Change rows that lead from one set of counted documents to another; documents that stay as they were cancel out."""
    return signed(old, -1).union(signed(new, 1))


class Rollup:
    """Totals under a folder that all executors share."""

    def __init__(self, spark: SparkSession, path: str):
        self.spark, self.path = spark, path.rstrip("/")

    def _fs(self, path: str):
        p = self.spark._jvm.org.apache.hadoop.fs.Path(path)
        return p.getFileSystem(self.spark._jsc.hadoopConfiguration()), p

    def _names_in(self, folder: str, marker: str) -> list[str]:
        fs, p = self._fs(f"{self.path}/{folder}")
        names = [s.getPath().getName() for s in fs.listStatus(p)] if fs.exists(p) else []
        return sorted(n for n in names if fs.exists(self._fs(f"{self.path}/{folder}/{n}/{marker}")[1]))

    def pending(self) -> list[str]:
        """Names of batches that are committed and not in the snapshot: a compaction apart at most."""
        there = self._names_in("batches", "_SUCCESS")
        done = self._compacted(there)
        return [n for n in there if n not in done]

    def _snapshot(self) -> str | None:
        whole = self._names_in("snapshots", "names/_SUCCESS")
        return f"{self.path}/snapshots/{whole[-1]}" if whole else None

    def _compacted(self, names: list[str]) -> set[str]:
        """Those of names that the snapshot holds; its list of names is asked, never collected."""
        at = self._snapshot()
        if not at or not names:
            return set()
        return {r.name for r in self.spark.read.schema("name string").parquet(f"{at}/names").filter(F.col("name").isin(names)).collect()}

    def commit(self, name: str, changes: DataFrame) -> bool:
        """Add a batch of change rows; False if a batch of that name is in already."""
        if name in self._names_in("batches", "_SUCCESS") or self._compacted([name]):
            return False
        changes.groupBy(*KEYS).agg(*[F.sum(m).alias(m) for m in MEASURES]).write.mode("overwrite").parquet(f"{self.path}/batches/{name}")
        return True

    def _sums(self, names: list[str], snapshot: str | None) -> DataFrame:
        paths = [f"{self.path}/batches/{n}" for n in names] + ([f"{snapshot}/totals"] if snapshot else [])
        if not paths:
            return self.spark.createDataFrame([], CHANGE)
        rows = self.spark.read.schema(CHANGE).parquet(*paths)
        sums = rows.groupBy(*KEYS).agg(*[F.sum(m).alias(m) for m in MEASURES])
        return sums.filter("docs <> 0 or tokens <> 0 or chars <> 0")

    def totals(self) -> DataFrame:
        return self._sums(self.pending(), self._snapshot())

    def compact(self) -> None:
        """Fold the batches committed so far into a new snapshot; its list of names, written last, commits it.

        Totals and names are of one list, so a batch that is committed meanwhile is in neither and stays pending. Batches of the
        snapshot before are deleted; those just folded stay for readers that have begun with them.
        """
        before, names = self._snapshot(), self.pending()
        folded = sorted(set(self._names_in("batches", "_SUCCESS")) - set(names))
        at = f"{self.path}/snapshots/{int(before.rsplit('/', 1)[1]) + 1 if before else 1:012d}"
        self._sums(names, before).write.mode("overwrite").parquet(f"{at}/totals")
        listed = self.spark.createDataFrame([(n,) for n in names], "name string")
        if before:
            listed = listed.union(self.spark.read.schema("name string").parquet(f"{before}/names"))
        listed.write.mode("overwrite").parquet(f"{at}/names")
        for n in folded:
            fs, p = self._fs(f"{self.path}/batches/{n}")
            fs.delete(p, True)


def estimated(rows: DataFrame) -> DataFrame:
    """Counted rows with a first guess of their tokens: four characters each."""
    return rows.withColumn("tokens", F.ceil(F.col("chars") / 4).cast("long"))


def rollup_of(docs: DataFrame, path: str, tokenizers: dict[str, str | None]) -> DataFrame:
    """Totals of all documents by tokenizer version, reached by the way a corpus takes.

    All documents come in with estimated tokens, half of them a second time by mistake; that half is deleted; all estimates are
    revised to true counts; batches are folded twice on the way. Every batch is committed twice, and the second does
    nothing. Totals must equal a fresh count.
    """
    rollup = Rollup(docs.sparkSession, path)
    for version, file in tokenizers.items():
        true = materialise(counted(docs, version, file), "counts")  # tokenized once
        guess = estimated(true)
        again = guess.filter(F.pmod(F.xxhash64("doc_id"), F.lit(2)) == 0)
        batches = {"load": signed(guess, 1), "reload": signed(again, 1), "delete": signed(again, -1), "revise": differences(guess, true)}
        for name, changes in batches.items():
            for _ in range(2):
                rollup.commit(f"{name}-{version}", changes)
        rollup.compact()
    return rollup.totals()
