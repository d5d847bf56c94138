"""Benchmark decontamination by template windows and slot consistency.

A text becomes a sequence of template tokens: numbers, units after numbers and names (capitalised words that do not
open a sentence) become typed placeholders whose surface is the slot's value; other words are lower-cased. Windows of
``WINDOW`` template tokens with at least ``LITERALS`` literal ones are hashed; windows of documents are hash-joined with
windows of benchmark items. For each (document, item) pair the aligned windows are then checked place by place. A place is an alignment
with those whose shift differs from its own by the item's length at most (what insertions and deletions make of a copy); within a place each slot value of the item must
stand for one value, and different values of the item for different ones, in order of the alignments' sizes. An item is leaked if at
least ``SHARE`` of its windows are matched consistently in one place, verbatim or re-parameterised; windows scattered over a text do not add up.

The benchmark's window hashes are sent to the tasks as a filter only while they number ``FILTER_WINDOWS`` at most; beyond that
all windows go to the join, which Spark shuffles. The result is the same.

Items with fewer than ``FEW`` such windows (names and numbers, all capitals, a few words, scripts without spaces) are also searched
by their surface: windows of ``surface`` tokens, joined and aligned in the same way, so that verbatim copies of every item with a
visible character are found. From ``FEW`` on the template windows are enough for that: what stands around a copy can change only its first
and last token, hence two windows. Templates of such items are not found re-parameterised where they have no window.

Defined cases: null, empty and blank texts match nothing; items shorter than a window use their whole token sequence as
one window, so an item of one word is found in every document that has the word; rows that share a doc_id count as
one document; rows with a null doc_id or item_id are not searched.
"""

from __future__ import annotations

import re
from collections.abc import Iterator

import numpy as np
import pandas as pd
import pyarrow as pa
import xxhash
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from graphsum.llm.pieces import bounded
from graphsum.sources.scratch import Scratch
from graphsum.sources.shared import Shared, release_memory

WINDOW = 8
LITERALS = 5
SHARE = 0.5
FEW = 4
FILTER_WINDOWS = 2_000_000
GROUP_CHARS = 2_000_000
TOKEN_CACHE = 200_000
#: Units that are replaced after a number.
UNITS = frozenset("% mm cm m km in ft mi mg g kg t ml l oz lb lbs s sec min h hr hrs ms hz khz mhz ghz kb mb gb tb w kw kwh v a usd eur gbp dollars euros meters metres kilometers kilometres grams kilograms liters litres seconds minutes hours days weeks months years miles feet inches pounds percent degrees".split())
NUMBER, UNIT, NAME = "\x01num", "\x01unit", "\x01name"
_TOKENS = re.compile(r"[^\W\d_]+(?:['’][^\W\d_]+)*|[.!?\n]|\d+(?:[.,:/]\d+)*|%").findall
_ENDS = frozenset(".!?\n")
#: Scripts without spaces (Thai, Lao, Myanmar, Khmer, kana, Han): each letter is a surface token.
_UNSPACED = "\u0e00-\u0eff\u1000-\u109f\u1780-\u17ff\u3005-\u3007\u3040-\u30ff\u31f0-\u31ff\u3400-\u4dbf\u4e00-\u9fff\uf900-\ufaff\U00020000-\U0003ffff"
_SURFACE = re.compile(rf"[{_UNSPACED}]|[^\W\d_{_UNSPACED}]+|\d+|[^\s\x01]").findall


def canonical(text: str | None) -> tuple[list[str], list[str]]:
    """Template tokens, and the surface of each (the slot's value for placeholders)."""
    tokens, values, opening, number = [], [], True, False
    add, keep = tokens.append, values.append
    for x in _TOKENS(text or ""):
        if x in _ENDS:
            opening, number = True, False
            continue
        low = x.lower()
        if number and low in UNITS:
            add(UNIT)
            number = False
        elif x[0].isdigit():
            add(NUMBER)
            number = True
        elif x == "%":
            continue
        else:
            add(NAME if low != x and not opening and x[0].isupper() else low)
            number = False
        keep(low)
        opening = False
    return tokens, values


def template(text: str | None) -> list[str]:
    """The tokens of ``canonical`` without the values; most words are lower case already and take the first branch."""
    out, opening, number = [], True, False
    add = out.append
    for x in _TOKENS(text or ""):
        if x.islower():
            add(UNIT if number and x in UNITS else x)
        elif x in _ENDS:
            opening, number = True, False
            continue
        elif x == "%":
            if not number:
                continue
            add(UNIT)
        elif x[0].isdigit():
            add(NUMBER)
            opening, number = False, True
            continue
        else:
            low = x.lower()
            add(UNIT if number and low in UNITS else NAME if low != x and not opening and x[0].isupper() else low)
        opening = number = False
    return out


def surface(text: str | None) -> list[str]:
    """Lower-cased words, numbers, letters of unspaced scripts and single symbols, in order."""
    return [x.lower() for x in _SURFACE(text or "")]


class _TokenHashes(dict):
    def __missing__(self, token: str) -> int:
        if len(self) >= TOKEN_CACHE:
            self.clear()
        h = self[token] = xxhash.xxh64_intdigest(token)
        return h


def windows(tokens: list[str], size: int, literals: int, cache: dict) -> tuple[np.ndarray, np.ndarray]:
    """Hashes (int64) and starts of the windows with enough literal tokens."""
    if not tokens:
        return np.empty(0, np.int64), np.empty(0, np.int64)
    size = min(size, len(tokens))
    h = np.fromiter(map(cache.__getitem__, tokens), np.uint64, len(tokens))
    n = len(tokens) - size + 1
    literal = np.zeros(len(tokens) + 1, np.int64)
    np.cumsum((h != cache[NUMBER]) & (h != cache[UNIT]) & (h != cache[NAME]), out=literal[1:])
    out = np.full(n, size, np.uint64)
    with np.errstate(over="ignore"):
        for i in range(size):
            out = out * np.uint64(0x9E3779B97F4A7C15) + h[i : i + n]
            out ^= out >> np.uint64(29)
    ok = np.flatnonzero(literal[size:] - literal[:-size] >= literals)
    return out[ok].view(np.int64), ok


def _windower(key: str, size: int, literals: int, only, short_sizes: list[int], words=template):
    """mapInArrow body: (key, h, start) of all windows, or of those in ``only``; sizes below ``size`` serve short items."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        cache, wanted = _TokenHashes(), None if only is None else only.value
        if wanted is not None:
            low = np.zeros(1 << 20, bool)
            low[wanted & ((1 << 20) - 1)] = True
        for batch in batches:
            for part in bounded(batch, GROUP_CHARS):
                keys, hashes, starts, n_tokens = [], [], [], []
                for k, x in zip(part.column(0).to_pylist(), part.column(1).to_pylist(), strict=True):
                    tokens = words(x)
                    for s in [size, *short_sizes]:
                        if s != size and len(tokens) <= s:
                            continue
                        h, at = windows(tokens, s, literals, cache)
                        if wanted is not None and len(h):
                            maybe = low[h & ((1 << 20) - 1)]
                            h, at = h[maybe], at[maybe]
                        if wanted is not None and len(h):
                            i = np.minimum(np.searchsorted(wanted, h), max(0, len(wanted) - 1))
                            hit = wanted[i] == h if len(wanted) else np.zeros(len(h), bool)
                            h, at = h[hit], at[hit]
                        if len(h):
                            keys.append(np.full(len(h), k))
                            hashes.append(h)
                            starts.append(at)
                            n_tokens.append(np.full(len(h), len(tokens)))
                if keys:
                    yield pa.RecordBatch.from_arrays([pa.array(np.concatenate(x).astype(np.int64)) for x in (keys, hashes, starts, n_tokens)], [key, "h", "start", "n_tokens"])
        del cache
        release_memory()

    return run


def _consistent(size: int, literals: int, share: float, parse=canonical):
    """mapInPandas body over (doc_id, text, item_id, item): the share of the item's windows that the best place matches consistently."""

    def judge(doc, item, cache) -> tuple[int, int, int]:
        (dt, dv), (bt, bv) = doc, item
        size_b = min(size, len(bt))
        bh, bs = windows(bt, size, literals, cache)
        dh, ds = windows(dt, size_b, literals, cache)
        at: dict[int, list[int]] = {}
        for h, s in zip(dh.tolist(), ds.tolist(), strict=True):
            at.setdefault(h, []).append(s)
        lines: dict[int, list[int]] = {}
        for h, s in zip(bh.tolist(), bs.tolist(), strict=True):
            for d in at.get(h, ()):
                lines.setdefault(d - s, []).append(s)
        best, reach = (0, 0), len(bt)
        by_size = sorted(lines, key=lambda shift: (-len(lines[shift]), shift))
        shifts, used = np.sort(np.fromiter(lines, np.int64, len(lines))), set()
        for centre in by_size:
            if centre in used:
                continue
            # One slot map for an alignment and those that insertions or deletions of up to the item's length make of it.
            near = shifts[np.searchsorted(shifts, centre - reach) : np.searchsorted(shifts, centre + reach, "right")].tolist()
            used.update(near)
            there: dict[tuple[str, str], str] = {}
            back: dict[tuple[str, str], str] = {}
            good, changed = set(), 0
            for shift in sorted(near, key=lambda x: (-len(lines[x]), abs(x - centre), x)):
                for s in lines[shift]:
                    slots = [(bt[i], bv[i], dv[i + shift]) for i in range(s, s + size_b) if bt[i][0] == "\x01"]
                    if all(there.get((k, b), d) == d and back.get((k, d), b) == b for k, b, d in slots):
                        there.update(((k, b), d) for k, b, d in slots)
                        back.update(((k, d), b) for k, b, d in slots)
                        if s not in good:
                            good.add(s)
                            changed = max(changed, sum(b != d for _, b, d in slots))
            best = max(best, (len(good), -changed))
        return best[0], len(bh), -best[1]

    def run(frames: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        cache = _TokenHashes()
        for frame in frames:
            rows = []
            for doc_id, part in frame.groupby("doc_id", sort=False):
                for text, same in part.groupby("text", sort=False):
                    doc = parse(text)
                    for item_id, item in zip(same["item_id"], same["item"], strict=True):
                        got, of, changed = judge(doc, parse(item), cache)
                        if of and got >= share * of:
                            rows.append((doc_id, item_id, got, of, got / of, changed == 0))
            yield pd.DataFrame(rows, columns=["doc_id", "item_id", "n_matched", "n_windows", "share", "verbatim"]).astype({"doc_id": "int64", "item_id": "int64"})

    return run


def _few_windows(size: int, literals: int):
    """mapInPandas body: the items with fewer than ``FEW`` template windows."""

    def run(frames: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        cache = _TokenHashes()
        for frame in frames:
            yield frame[[len(windows(template(x), size, literals, cache)[0]) < FEW for x in frame["text"]]]

    return run


def _surface_twice(text: str | None) -> tuple[list[str], list[str]]:
    tokens = surface(text)
    return tokens, tokens


def _search(docs: DataFrame, items: DataFrame, window: int, literals: int, share: float, filter_windows: int, scratch: Scratch, name: str, words, parse) -> DataFrame:
    """Pairs found by the windows of ``words``; ``parse`` gives these tokens with their values."""
    spark = docs.sparkSession
    schema = "{} long, h long, start long, n_tokens long"
    theirs = scratch.save(items.mapInArrow(_windower("item_id", window, literals, None, [], words), schema.format("item_id")), f"{name}items")
    short = sorted({r["n_tokens"] for r in theirs.where(F.col("n_tokens") < window).select("n_tokens").distinct().collect()})
    n = theirs.select("h").distinct().count()
    only = None
    if n <= filter_windows:
        only = Shared(spark, np.sort(theirs.select("h").distinct().toPandas()["h"].to_numpy(np.int64)))
    ours = docs.mapInArrow(_windower("doc_id", window, literals, only, short, words), schema.format("doc_id"))
    counts = theirs.groupBy("item_id").agg(F.count(F.lit(1)).alias("of"))
    hits = ours.select("doc_id", "h").distinct().join(theirs.select("item_id", "h", "start"), "h").select("doc_id", "item_id", "start").distinct()
    pairs = hits.groupBy("doc_id", "item_id").agg(F.count(F.lit(1)).alias("got")).join(counts, "item_id").where(F.col("got") >= F.col("of") * share)
    pairs = scratch.save(pairs.select("doc_id", "item_id"), f"{name}pairs")
    texts = docs.join(pairs.select("doc_id").distinct(), "doc_id", "left_semi").join(pairs, "doc_id").join(items.withColumnRenamed("text", "item"), "item_id")
    return texts.select("doc_id", "text", "item_id", "item").mapInPandas(_consistent(window, literals, share, parse), "doc_id long, item_id long, n_matched long, n_windows long, share double, verbatim boolean")


def leaks(docs: DataFrame, benchmark: DataFrame, window: int = WINDOW, literals: int = LITERALS, share: float = SHARE, filter_windows: int = FILTER_WINDOWS, scratch: Scratch | None = None) -> DataFrame:
    """One row per leaked pair: ``doc_id, item_id, n_matched, n_windows, share, verbatim``; of template windows where these find the pair, else of surface windows."""
    scratch = scratch or Scratch(docs.sparkSession, "leaks")
    docs = docs.where("doc_id is not null and text is not null").select(F.col("doc_id").cast("long"), "text")
    items = benchmark.where("item_id is not null and text is not null").select(F.col("item_id").cast("long"), "text")
    found = _search(docs, items, window, literals, share, filter_windows, scratch, "", template, canonical).withColumn("by_template", F.lit(True))
    few = scratch.save(items.mapInPandas(_few_windows(window, literals), "item_id long, text string"), "few")
    if not few.isEmpty():
        # One key for each item row, so that rows which share an item_id are searched on their own.
        keyed = few.distinct().withColumn("key", F.xxhash64("item_id", "text"))
        exact = _search(docs, keyed.select(F.col("key").alias("item_id"), "text"), window, 0, share, filter_windows, scratch, "surface_", surface, _surface_twice)
        exact = exact.withColumnRenamed("item_id", "key").join(keyed.select("key", "item_id"), "key")
        found = found.unionByName(exact.drop("key").withColumn("by_template", F.lit(False)))
    best = F.max_by(F.struct("n_matched", "n_windows", "share", "verbatim"), F.struct("by_template", "n_matched", "verbatim"))
    return found.groupBy("doc_id", "item_id").agg(best.alias("r")).select("doc_id", "item_id", "r.*")


def decontaminate(docs: DataFrame, benchmark: DataFrame, scratch: Scratch | None = None, **options) -> DataFrame:
    """``docs`` without the documents that hold a leaked item."""
    scratch = scratch or Scratch(docs.sparkSession, "clean")
    gone = scratch.save(leaks(docs, benchmark, scratch=scratch, **options).select("doc_id").distinct(), "gone")
    return docs.join(gone, "doc_id", "left_anti").select(*docs.columns)
