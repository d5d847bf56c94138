"""Near-duplicate documents by bottom-k sketches from one hash function.

1. Every whole text becomes the set of its hashed word shingles; the k smallest hashes are its
   sketch. Texts with equal sets form a class; one representative goes on.
2. Inverted lists of retained values: values that only one class retains link nothing. The rest
   are ordered by how many classes retain them, rare first, and each class is listed under a
   prefix of its sketch: two sketches that share at least ``s`` values meet in the first
   ``kept - s + 1``. For sets that fit a sketch ``s`` is exact; otherwise it is the largest count
   with P(fewer shared retained values | Jaccard = threshold) <= ``miss``.
3. Each list pairs its classes with its most central member only; union-sketch estimation filters,
   exact Jaccard on the full sets verifies, and the links give first components.
4. Exactness without all pairs of a group: only classes of lists that still hold several components go on.
   Their full sets are ordered by frequency among them, rare first, and pairs across components are formed at a
   shared shingle only if both positions leave room for the overlap that the threshold asks for; copies
   with edits of their own do not meet at what the whole group shares. Estimate and verify as before.
5. Components of all links, by star contraction.

No list, bucket or candidate set is capped.

Defined cases: null, empty and word-less texts have an empty set and link with nothing; a text of
fewer words than a shingle is one shingle; rows that share a doc_id are one document and are
linked; rows with a null doc_id are linked with nothing and kept (their component is null).
"""

from __future__ import annotations

import math
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
import xxhash
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from graphsum.llm.components import connected_components
from graphsum.sources.scratch import Scratch
from graphsum.sources.shared import Shared, release_memory

K = 64
MISS = 1e-9
WORD_CACHE = 200_000
BITS = 1 << 24


class _WordHashes(dict):
    """64-bit hashes of words, bounded: it starts anew when it is full."""

    def __missing__(self, word: bytes) -> int:
        if len(self) >= WORD_CACHE:
            self.clear()
        h = self[word] = xxhash.xxh64_intdigest(word)
        return h


def _mix(h: np.ndarray) -> np.ndarray:
    h = (h ^ (h >> np.uint64(30))) * np.uint64(0xBF58476D1CE4E5B9)
    h = (h ^ (h >> np.uint64(27))) * np.uint64(0x94D049BB133111EB)
    return h ^ (h >> np.uint64(31))


def shingle_set(text: str | None, words: int, cache: dict) -> np.ndarray:
    """Sorted distinct hashes (as int64) of the word shingles of a text; bytes methods treat ASCII only."""
    w = (text or "").encode("utf-8", "surrogatepass").lower().split()
    if not w:
        return np.empty(0, np.int64)
    h = np.fromiter(map(cache.__getitem__, w), np.uint64, len(w))
    n = max(1, len(w) - words + 1)
    out = np.full(n, min(len(w), words), np.uint64)
    for i in range(min(len(w), words)):
        out = _mix(out * np.uint64(0x9E3779B97F4A7C15) + h[i : i + n])
    return np.unique(out.view(np.int64))


def _list_column(parts: list[np.ndarray]) -> pa.Array:
    offsets = np.zeros(len(parts) + 1, np.int32)
    np.cumsum([len(p) for p in parts], out=offsets[1:])
    return pa.ListArray.from_arrays(pa.array(offsets), pa.array(np.concatenate(parts) if parts else np.empty(0, np.int64)))


def _signer(words: int, limit: int | None, bitmap: Shared | None = None):
    """mapInArrow body over (doc_id, text[, bit]): the set's size, its 128-bit name and its first ``limit`` hashes (all if None).

    With a ``bitmap``, rows whose ``bit`` is not set are left out.
    """

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        cache = _WordHashes()
        for batch in batches:
            if bitmap is not None:
                bit = np.asarray(batch.column(2)).astype(np.uint64)
                batch = batch.filter(pa.array((bitmap.value[bit >> np.uint64(6)] >> (bit & np.uint64(63)) & np.uint64(1)).astype(bool)))
            for at in range(0, batch.num_rows, 1000):
                part = batch.slice(at, 1000)
                n, s1, s2, kept = [], [], [], []
                for text in part.column("text"):
                    s = shingle_set(text.as_py(), words, cache)
                    d = xxhash.xxh3_128_digest(s.tobytes())
                    n.append(len(s))
                    s1.append(int.from_bytes(d[:8], "big", signed=True))
                    s2.append(int.from_bytes(d[8:], "big", signed=True))
                    kept.append(s[:limit])
                yield pa.RecordBatch.from_arrays([part.column("doc_id"), pa.array(n, pa.int64()), pa.array(s1, pa.int64()), pa.array(s2, pa.int64()), _list_column(kept)], ["doc_id", "n", "s1", "s2", "h"])
        del cache
        release_memory()

    return run


SIGNED = "doc_id long, n long, s1 long, s2 long, h array<long>"


def _bit(c: str):
    return F.pmod(F.xxhash64(c), F.lit(BITS))


def _bitmap(ids: DataFrame) -> Shared:
    """A bitmap of ``BITS`` bits in which those of the given doc_ids are set: of one size however many they are."""
    words = ids.select(_bit("doc_id").alias("b")).groupBy(F.shiftright("b", 6).alias("w")).agg(F.bit_or(F.expr("shiftleft(1L, cast(b & 63 as int))")).alias("x")).toPandas()
    out = np.zeros(BITS >> 6, np.int64)
    out[words["w"].to_numpy(np.int64)] = words["x"].to_numpy(np.int64)
    return Shared(ids.sparkSession, out.view(np.uint64))


def least_shared(k: int, threshold: float, miss: float = MISS) -> int:
    """Largest s with P(Binomial(k, threshold) < s) <= miss; sampling without replacement is tighter still."""
    below, s = 0.0, 0
    while s < k:
        below += math.comb(k, s) * threshold**s * (1 - threshold) ** (k - s)
        if below > miss:
            break
        s += 1
    return max(1, s)


def _candidates_to_links(pairs: DataFrame, reps: DataFrame, sets: DataFrame, scratch: Scratch, k: int, percent: int, s: int) -> DataFrame:
    """Of the pairs (a, b), those whose union sketch and whose full sets reach the threshold."""
    sk = lambda x: reps.select(F.col("class_id").alias(x), F.col("h").alias(f"h_{x}"))
    union = F.slice(F.array_sort(F.array_union("h_a", "h_b")), 1, k)
    est = (
        pairs.join(sk("a"), "a").join(sk("b"), "b")
        .withColumn("u", union)
        .withColumn("x", F.size(F.array_intersect("u", F.array_intersect("h_a", "h_b"))))
        .where(F.when(F.size("u") < k, F.col("x") * 100 >= F.size("u") * percent).otherwise(F.col("x") >= s))
        .select("a", "b")
    )
    est = scratch.save(est, "estimated")
    full = lambda x: sets.select(F.col("class_id").alias(x), F.col("n").alias(f"n_{x}"), F.col("h").alias(f"f_{x}"))
    both = est.join(full("a"), "a").join(full("b"), "b").withColumn("i", F.size(F.array_intersect("f_a", "f_b")).cast("long"))
    return scratch.save(both.where(F.col("i") * 100 >= (F.col("n_a") + F.col("n_b") - F.col("i")) * percent).select("a", "b"), "links")


def _sets_of(docs: DataFrame, words: int, limit: int | None, ids: DataFrame | None) -> DataFrame:
    """Signed rows of ``docs``; with ``ids`` (doc_id) of about those only: the texts are not shuffled, a bitmap of fixed size leaves few others in."""
    if ids is None:
        return docs.mapInArrow(_signer(words, limit), SIGNED)
    return docs.where("doc_id is not null").withColumn("bit", _bit("doc_id")).mapInArrow(_signer(words, limit, _bitmap(ids)), SIGNED)


def near_duplicates(docs: DataFrame, words: int = 5, percent: int = 80, k: int = K, miss: float = MISS, scratch: Scratch | None = None, only: DataFrame | None = None) -> DataFrame:
    """Per row of ``docs`` (doc_id, text), or per row whose doc_id is in ``only`` (doc_id): ``doc_id, n_shingles, component_id, kept``; links are Jaccard * 100 >= ``percent``."""
    spark = docs.sparkSession
    scratch = scratch or Scratch(spark, "minhash")
    docs = docs.select(F.col("doc_id").cast("long"), "text")
    t, s = percent / 100, least_shared(k, percent / 100, miss)
    signed = _sets_of(docs, words, k, only)
    if only is not None:
        signed = signed.join(only, "doc_id", "left_semi")
    signed = scratch.save(signed, "signed")
    rows = signed.where("n > 0 and doc_id is not null")

    # Classes of equal sets, named by their smallest doc_id.
    classes = scratch.save(rows.groupBy("s1", "s2").agg(F.min("doc_id").alias("class_id")), "classes")
    one = classes.withColumnRenamed("class_id", "doc_id")
    reps = rows.join(one, ["doc_id", "s1", "s2"]).dropDuplicates(["doc_id", "s1", "s2"])
    reps = scratch.save(reps.withColumnRenamed("doc_id", "class_id"), "reps")
    whole, signed = signed, scratch.save(signed.drop("h"), "named")
    scratch.drop(whole)

    # Inverted lists of the retained values that several classes retain.
    values = reps.select("class_id", "s1", "n", F.size("h").alias("kept"), F.explode("h").alias("v"))
    shared = scratch.save(values.groupBy("v").agg(F.count(F.lit(1)).alias("df")).where("df > 1"), "shared")
    need = F.when(F.col("n") <= int(k * t), F.ceil(F.col("n") * percent / 100)).otherwise(F.lit(s))
    by_class = Window.partitionBy("class_id", "s1")
    listed = (
        values.join(shared, "v")
        .withColumn("rank", F.row_number().over(by_class.orderBy("df", "v")))
        .withColumn("common", F.count(F.lit(1)).over(by_class))
        .withColumn("weight", F.sum("df").over(by_class))
        .where(F.col("rank") + F.col("kept") - F.col("common") <= F.col("kept") - need + 1)
        .withColumn("centre", F.struct((F.col("kept") - F.col("common")).alias("x"), (-F.col("weight")).alias("y"), F.col("class_id").alias("z"), "n"))
    )
    listed = scratch.save(listed.select("v", "class_id", "s1", "n", "centre"), "listed")

    # First links: every class of a list against the most central class of that list.
    pivots = scratch.save(listed.groupBy("v").agg(F.min("centre").alias("p"), F.count(F.lit(1)).alias("c")).where("c > 1").select("v", F.col("p.z").alias("b"), F.col("p.n").alias("n_b")), "pivots")
    close = F.least("n", "n_b") * 100 >= F.greatest("n", "n_b") * percent
    pairs = scratch.save(listed.join(pivots, "v").where((F.col("class_id") != F.col("b")) & close).select(F.col("class_id").alias("a"), "b").distinct(), "pairs")
    meeting = listed.join(pivots.select("v"), "v", "left_semi").select("class_id").distinct()
    chosen = scratch.save(meeting.join(reps.select("class_id", "s1", "s2"), "class_id"), "chosen")
    # The texts are read again. Sets that nobody asks for and that the bitmap lets through join with nothing; they are left out by a
    # join, which moves all sets, only where the bitmap is too full to hold them back.
    crowded = chosen.count() > BITS // 8
    sets = _sets_of(docs, words, None, chosen.select(F.col("class_id").alias("doc_id"))).withColumnRenamed("doc_id", "class_id")
    sets = sets.join(chosen, ["class_id", "s1", "s2"], "left_semi") if crowded else sets
    sets = scratch.save(sets.select("class_id", "s1", "n", "h"), "sets")
    links = _candidates_to_links(pairs, reps, sets, scratch, k, percent, s)
    first = scratch.save(connected_components(links, scratch), "first")

    # What is left: lists that hold several components.
    now = listed.select("v", "class_id", "s1", "n").join(first.withColumnRenamed("id", "class_id"), "class_id", "left")
    now = scratch.save(now.withColumn("c", F.coalesce("component", "class_id")).select("v", "class_id", "s1", "n", "c"), "now")
    mixed = scratch.save(now.groupBy("v").agg(F.min("c").alias("lo"), F.max("c").alias("hi")).where("lo < hi").select("v"), "mixed")
    rest = scratch.save(now.join(mixed, "v"), "rest")
    members = rest.select("class_id", "c").distinct()
    own = scratch.save(sets.join(members, "class_id").select("class_id", "s1", "n", "c", F.explode("h").alias("w")), "own")
    held = scratch.save(own.groupBy("w").agg(F.count(F.lit(1)).alias("df"), F.min("class_id").alias("class_id"), F.min("s1").alias("s1")), "held")
    private = held.where("df = 1").groupBy("class_id", "s1").agg(F.count(F.lit(1)).alias("private"))
    ranked = own.join(held.where("df > 1").select("w", "df"), "w").withColumn("rank", F.row_number().over(by_class.orderBy("df", "w")))
    ranked = ranked.join(private, ["class_id", "s1"], "left").withColumn("left", F.col("n") - F.coalesce("private", F.lit(0)) - F.col("rank") + 1)
    ranked = scratch.save(ranked.where(F.col("left") * 100 >= F.col("n") * percent).select("w", "class_id", "n", "c", "left"), "ranked")
    scratch.drop(own, held)
    x, y = ranked.alias("x"), ranked.alias("y")
    near = F.least("x.n", "y.n") * 100 >= F.greatest("x.n", "y.n") * percent
    room = F.least("x.left", "y.left") * (100 + percent) >= (F.col("x.n") + F.col("y.n")) * percent
    possible = (F.col("x.class_id") < F.col("y.class_id")) & (F.col("x.c") != F.col("y.c")) & near & room
    across = x.join(y, (F.col("x.w") == F.col("y.w")) & possible).select(F.col("x.class_id").alias("a"), F.col("y.class_id").alias("b")).distinct()
    tried = pairs.select(F.least("a", "b").alias("a"), F.greatest("a", "b").alias("b"))
    across = scratch.save(across.join(tried, ["a", "b"], "left_anti"), "across")
    more = _candidates_to_links(across, reps, sets, scratch, k, percent, s)

    # Rows that share a doc_id are one document.
    named = scratch.save(signed.join(classes, ["s1", "s2"], "left").select("doc_id", F.col("n").alias("n_shingles"), F.when(F.col("n") > 0, F.col("class_id")).alias("class_id")), "named")
    twice = named.groupBy("doc_id").agg(F.min("class_id").alias("a"), F.max("class_id").alias("z")).where("doc_id is not null and a < z").select("doc_id", "a")
    same = named.join(twice, "doc_id").select("a", F.col("class_id").alias("b"))
    components = connected_components(first.select(F.col("id").alias("a"), F.col("component").alias("b")).unionByName(more).unionByName(same), scratch)
    components = scratch.save(components, "components")
    scratch.drop(sets, reps, listed, now, rest, ranked)
    out = named.join(components.select(F.col("id").alias("class_id"), "component"), "class_id", "left")
    component = F.when(F.col("doc_id").isNotNull(), F.coalesce("component", "class_id", "doc_id"))
    return out.select("doc_id", "n_shingles", component.alias("component_id"), F.coalesce(F.col("doc_id") == component, F.lit(True)).alias("kept"))


def keep_one(docs: DataFrame, words: int = 5, percent: int = 80, **options) -> DataFrame:
    """The rows of ``docs`` that represent their group; of rows that share a doc_id all stay or all go."""
    found = near_duplicates(docs, words, percent, **options)
    scratch = options.get("scratch") or Scratch(docs.sparkSession, "keep")
    gone = scratch.save(found.where("not kept").select("doc_id").distinct(), "gone")
    return docs.join(gone, "doc_id", "left_anti").select(*docs.columns)


#: Fixed value: what counts as blank at the ends of a text.
BLANK = r"^[\x20\x09-\x0D]*$"


def keep_one_version(docs: DataFrame, earlier: DataFrame, words: int = 5, percent: int = 80, scratch: Scratch | None = None) -> DataFrame:
    """As ``keep_one``, after a step that took parts out of texts; copies are also found by what they were.

    First one document of each group by present texts stays; of these, one of each group by the texts of ``earlier`` (doc_id, text), so that copies are
    found of which the step left what they share in one only. A group by earlier texts is represented by its smallest doc_id whose
    text is not emptied; a document that the step emptied (blank now, not blank earlier) goes, as all it held stands elsewhere. Documents
    that were blank before stay. The passes follow each other so that the tables of one are gone before the next begins.
    """
    spark = docs.sparkSession
    scratch, first = scratch or Scratch(spark, "keep"), Scratch(spark, "present")
    ids = lambda df: df.select(F.col("doc_id").cast("long")).where("doc_id is not null").distinct()
    copies = scratch.save(near_duplicates(docs, words, percent, scratch=first).where("not kept").select("doc_id").distinct(), "copies")
    first.clear()
    # Shuffle files go when the driver's objects that hold them do.
    spark._jvm.System.gc()
    blank = F.coalesce("text", F.lit("")).rlike(BLANK).alias("blank")
    empty = docs.select(F.col("doc_id").cast("long"), blank).groupBy("doc_id").agg(F.bool_and("blank").alias("blank")).where("blank").select("doc_id")
    emptied = scratch.save(ids(earlier.select("doc_id", blank).where("not blank")).join(empty, "doc_id", "left_semi"), "emptied")
    left = scratch.save(ids(docs).join(copies, "doc_id", "left_anti"), "left")
    found = near_duplicates(earlier, words, percent, scratch=scratch, only=left)
    members = scratch.save(found.groupBy("doc_id").agg(F.min("component_id").alias("component_id")), "members")
    # Only groups whose smallest document is emptied need another representative.
    lost = emptied.select(F.col("doc_id").alias("component_id"))
    heads = members.join(lost, "component_id", "left_semi").join(emptied, "doc_id", "left_anti").groupBy("component_id").agg(F.min("doc_id").alias("head"))
    gone = members.join(scratch.save(heads, "heads"), "component_id", "left").where(F.col("doc_id") != F.coalesce("head", "component_id")).select("doc_id")
    gone = scratch.save(gone.unionByName(copies).unionByName(emptied).distinct(), "gone")
    return docs.join(gone, "doc_id", "left_anti").select(*docs.columns)
