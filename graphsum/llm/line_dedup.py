"""Line deduplication over levelled sorted runs of line hashes (native: DataFrame functions only).

The store of seen lines is a set of sorted, bucketed runs arranged in levels, as in a
log-structured merge tree. A batch of documents hashes its lines, merge-anti-joins every run,
and what is left becomes a new run of level 0. When a level holds ``fanout`` runs they are merged
into one run of the next level. A run row is ``(h1, h2, owner)``: a 128-bit key of a line and the
smallest doc_id that holds it. Because batches arrive in ascending ranges of doc_id, the owner
found first is the smallest one, so the result equals a global computation for any batch count.

Defined cases: a null or empty text is one empty line; lines whose key has fewer than
``min_chars`` code points are never dropped; rows that share a doc_id are one document for
ownership; rows with a null doc_id own nothing and lose nothing; an empty table gives an empty
result. Extra columns of the input are ignored by ``line_dedup`` and kept by ``dedup_documents``, whatever their names (``n_lines`` and
``n_dropped`` are replaced).
"""

from __future__ import annotations

import uuid

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from graphsum.functions.text import ascii_lower
from graphsum.sources.scratch import Scratch

#: The characters that are stripped from both ends of a line.
STRIP = " \t\n\x0b\x0c\r"
MIN_CHARS = 10
BATCHES = 4
FANOUT = 2


def lines_of(text: Column) -> Column:
    return F.split(F.coalesce(text, F.lit("")), "\n", -1)


class LevelledRuns:
    """Sorted runs of line keys by level; each is a bucketed table, so a join reads it without a shuffle."""

    def __init__(self, spark: SparkSession, scratch: Scratch, fanout: int = FANOUT, buckets: int | None = None):
        self.spark, self.scratch, self.fanout = spark, scratch, fanout
        self.buckets = buckets or int(spark.conf.get("spark.sql.shuffle.partitions"))
        self.levels: list[list[str]] = []
        self.compactions = 0

    def _write(self, run: DataFrame) -> str:
        name = f"line_run_{uuid.uuid4().hex[:16]}"
        (
            run.repartition(self.buckets, "h1", "h2")
            .write.bucketBy(self.buckets, "h1", "h2").sortBy("h1", "h2")
            .option("path", self.scratch.path("run")).saveAsTable(name)
        )
        return name

    def runs(self) -> list[DataFrame]:
        return [self.spark.table(name) for level in self.levels for name in level]

    def add(self, run: DataFrame) -> None:
        """Add a run whose keys are in no other run, then compact the levels that are full."""
        if not self.levels:
            self.levels.append([])
        self.levels[0].append(self._write(run.select("h1", "h2", "owner")))
        at = 0
        while len(self.levels[at]) >= self.fanout:
            full, self.levels[at] = self.levels[at], []
            merged = self.spark.table(full[0])
            for name in full[1:]:
                merged = merged.unionByName(self.spark.table(name))
            if at + 1 == len(self.levels):
                self.levels.append([])
            self.levels[at + 1].append(self._write(merged))
            self.compactions += 1
            for name in full:
                self._forget(name)
            at += 1

    def _forget(self, name: str) -> None:
        at = self.spark.sql(f"DESCRIBE FORMATTED {name}").where("col_name = 'Location'").first()["data_type"]
        self.spark.sql(f"DROP TABLE {name}")
        fs, p = self.scratch._fs(at)
        fs.delete(p, True)

    def close(self) -> None:
        for level in self.levels:
            for name in level:
                self._forget(name)
        self.levels = []

    def split(self, firsts: DataFrame) -> tuple[DataFrame | None, DataFrame]:
        """Rows of ``firsts`` whose key some run holds (with that run's owner), and the others."""
        seen, new = None, firsts
        for run in self.runs():
            hit = firsts.drop("owner").hint("merge").join(run, ["h1", "h2"])
            seen = hit if seen is None else seen.unionByName(hit)
            new = new.hint("merge").join(run, ["h1", "h2"], "left_anti")
        return seen, new


def occurrences(docs: DataFrame, min_chars: int = MIN_CHARS) -> DataFrame:
    """One row per line that may be dropped: ``doc_id, th, pos, h1, h2``; ``th`` tells texts of one doc_id apart."""
    lines = (
        docs.where(F.col("doc_id").isNotNull() & (F.length("text") >= min_chars))
        .select("doc_id", F.xxhash64("text").alias("th"), F.posexplode(F.split(ascii_lower(F.col("text")), "\n", -1)).alias("pos", "line"))
        .withColumn("key", F.btrim("line", F.lit(STRIP)))
        .where(F.length("key") >= min_chars)
    )
    return lines.select("doc_id", "th", "pos", F.xxhash64("key").alias("h1"), F.xxhash64(F.lit(1), "key").alias("h2"))


def dropped_positions(docs: DataFrame, scratch: Scratch, min_chars: int = MIN_CHARS, batches: int = BATCHES, fanout: int = FANOUT) -> DataFrame:
    """``doc_id, th, gone`` where ``gone`` holds the sorted positions of the lines that a document loses."""
    spark = docs.sparkSession
    bounds = docs.agg(F.percentile_approx("doc_id", [i / batches for i in range(1, batches)], 1000).alias("b")).first()["b"] if batches > 1 else None
    bounds = sorted(set(bounds or []))
    batch = F.lit(0)
    for i, b in enumerate(bounds):
        batch = F.when(F.col("doc_id") > b, i + 1).otherwise(batch)
    occ = scratch.save(occurrences(docs, min_chars).withColumn("batch", batch), "lines", ["batch"])
    runs, drops = LevelledRuns(spark, scratch, fanout), []
    for i in range(len(bounds) + 1):
        mine = occ.where(F.col("batch") == i)
        firsts = scratch.save(mine.groupBy("h1", "h2").agg(F.min("doc_id").alias("owner"), F.max("doc_id").alias("last")), "firsts")
        seen, new = runs.split(firsts)
        new = scratch.save(new, "new")
        repeated = new.where("last > owner").select("h1", "h2", "owner")
        repeated = scratch.save(repeated if seen is None else repeated.unionByName(seen.select("h1", "h2", "owner")), "repeated")
        runs.add(new)
        drops.append(scratch.save(mine.join(repeated, ["h1", "h2"]).where("doc_id > owner").select("doc_id", "th", "pos"), "drops"))
        scratch.drop(firsts, new)
    runs.close()
    gone = drops[0]
    for d in drops[1:]:
        gone = gone.unionByName(d)
    return gone.groupBy("doc_id", "th").agg(F.array_sort(F.collect_set("pos")).alias("gone"))


def kept_lines(lines: Column, gone: Column) -> Column:
    """``lines`` without the positions ``gone``, in linear time if ``lines`` is a column and not an expression, which would be computed for each line."""
    return F.transform(F.array_except(F.sequence(F.lit(0), F.size(lines) - 1), gone), lambda i: F.get(lines, i))


def dedup_documents(docs: DataFrame, min_chars: int = MIN_CHARS, batches: int = BATCHES, fanout: int = FANOUT, scratch: Scratch | None = None) -> DataFrame:
    """``docs`` with its text reduced to the kept lines, plus ``n_lines`` and ``n_dropped``."""
    scratch = scratch or Scratch(docs.sparkSession, "lines")
    gone = dropped_positions(docs, scratch, min_chars, batches, fanout).select(F.col("doc_id").alias("_d"), F.col("th").alias("_th"), F.col("gone").alias("_gone"))
    rows = docs.select(F.struct(*(F.col(f"`{c}`") for c in docs.columns)).alias("_row"), F.col("doc_id").alias("_i"), F.xxhash64("text").alias("_k"))
    # The texts are streamed past a hash table of the positions, as sorting them takes memory for whole texts.
    joined = rows.join(gone.hint("shuffle_hash"), (F.col("_i") == F.col("_d")) & (F.col("_k") == F.col("_th")), "left")
    old = F.col("_row")["text"]
    joined = joined.select("_row", "_gone", lines_of(old).alias("_lines"))
    text = F.when(F.col("_gone").isNull(), old).otherwise(F.array_join(kept_lines(F.col("_lines"), F.col("_gone")), "\n"))
    same = [(text if c == "text" else F.col("_row")[c]).alias(c) for c in docs.columns if c not in ("n_lines", "n_dropped")]
    return joined.select(*same, F.size("_lines").cast("long").alias("n_lines"), F.coalesce(F.size("_gone"), F.lit(0)).cast("long").alias("n_dropped"))


def line_dedup(docs: DataFrame, **options) -> DataFrame:
    """Per document: ``doc_id, n_lines, n_dropped, kept_sha256``."""
    done = dedup_documents(docs.select("doc_id", "text"), **options)
    return done.select("doc_id", "n_lines", "n_dropped", F.sha2(F.coalesce("text", F.lit("")).cast("binary"), 256).alias("kept_sha256"))
