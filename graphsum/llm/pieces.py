"""SentencePiece encoding by sampling over the piece lattice, and decoding.

A segmentation of a text is drawn with probability proportional to the product of its pieces' weights, by forward
filtering (sums of the weights of all ways to reach a position) and backward sampling (from the end, an
incoming piece is drawn in proportion to weight times forward sum). The given model ranks its pieces
instead of weighting them, so a piece of rank r has the weight ``(r + RANK_SHIFT) ** -alpha`` (a Zipf law; ``alpha`` flattens or
sharpens it). No piece spans a space after another character or a newline, so the lattice of a text is a
chain of independent chunks, and a distinct chunk needs one lattice for all its occurrences in a group of texts. Chunks over ``SHORT`` characters (unspaced
scripts, encoded data) are cut further where no piece spans the position.

The draws are a pure function of (seed, row key, position of the chunk, step), so any partitioning, retry
or batch size gives the same segmentation. Characters without a piece become their UTF-8 bytes, hence decoding is lossless for
every text, the piece mark U+2581 included.

Defined cases: a null text counts as empty, an empty text has no pieces; a null key has its own seed; repeated rows with one key and text get one segmentation.
"""

from __future__ import annotations

import hashlib
import math
import re
from array import array
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
import pyarrow.compute  # noqa: F401
import sentencepiece
import xxhash
from pyspark.sql import DataFrame

from graphsum.sources.shared import Shared, release_memory

#: Where the public vocabulary files are; a parameter of every function that needs one.
MODEL = "/opt/tokenizers/piece_bpe_32k.model"
ALPHA = 0.5
SEED = 17
RANK_SHIFT = 10.0
MARK = "▁"
SHORT = 48
LEADING = 20
CUT_WINDOW = 100_000
#: Texts are sampled in groups of about so many characters.
GROUP_CHARS = 1_500_000


class Pieces:
    """The vocabulary as plain data, small enough to send to executors."""

    def __init__(self, model: str = MODEL):
        m = sentencepiece.SentencePieceProcessor(model_file=model)
        ids = range(m.get_piece_size())
        self.bytes = {int(m.id_to_piece(i)[3:5], 16): i for i in ids if m.is_byte(i)}
        if len(self.bytes) != 256:
            raise ValueError("lossless encoding needs a model with byte pieces")
        self.text = {i: m.id_to_piece(i).replace(MARK, " ") for i in ids if not (m.is_byte(i) or m.is_control(i) or m.is_unknown(i) or m.is_unused(i))}
        if any("\n" in p or " " in p.lstrip(" ") for p in self.text.values()):
            raise ValueError("a piece spans a newline or an inner space; chunks would not be independent")

    def table(self) -> list[bytes]:
        out = [b""] * (1 + max([*self.text, *self.bytes.values()]))
        for i, p in self.text.items():
            out[i] = p.encode()
        for b, i in self.bytes.items():
            out[i] = bytes([b])
        return out


def decode_ids(ids, table: list[bytes]) -> str:
    return b"".join(map(table.__getitem__, ids)).decode()[1:]


_GOLDEN, _B = np.uint64(0x9E3779B97F4A7C15), np.uint64(0x100000001B3)


def _mixed(z: np.ndarray) -> np.ndarray:
    z = (z ^ (z >> np.uint64(30))) * np.uint64(0xBF58476D1CE4E5B9)
    z = (z ^ (z >> np.uint64(27))) * np.uint64(0x94D049BB133111EB)
    return z ^ (z >> np.uint64(31))


def _uniform(z: np.ndarray) -> np.ndarray:
    return (_mixed(z) >> np.uint64(11)).astype(np.float64) * 2.0**-53


class _Numbers(dict):
    """Consecutive numbers in order of first use."""

    def __missing__(self, key) -> int:
        n = self[key] = len(self)
        return n


class Sampler:
    """Forward filtering and backward sampling for many chunks at once.

    The distinct chunks of a group of texts are laid end to end; the arcs of their lattices are found by
    extending all starts by one character at a time while some piece has that prefix. Forward sums go by
    position over all chunks, backward draws by step over all occurrences. Chunks that stay over ``SHORT``
    characters go one by one.
    """

    def __init__(self, pieces: Pieces, alpha: float = ALPHA, seed: int = SEED):
        self.seed, self.alpha = seed, alpha
        self.short = max(1, min(SHORT, int(280 / (4.6 * max(alpha, 1e-9)))))
        weight = {i: (r + RANK_SHIFT) ** -alpha for r, i in enumerate(pieces.text)}
        self.rare = (len(pieces.text) + RANK_SHIFT) ** -alpha
        self.longest = max(map(len, pieces.text.values()))
        self.trie: dict[str, int] = {}
        for p in pieces.text.values():
            for i in range(1, len(p)):
                self.trie.setdefault(p[:i], -1)
        self.trie |= {p: i for i, p in pieces.text.items()}
        self.byte_ids = np.array([pieces.bytes[b] for b in range(256)], np.int32)
        self.weight = np.zeros(max(weight) + 1)
        self.weight[list(weight)] = list(weight.values())
        with np.errstate(over="ignore"):
            h = np.zeros(len(self.trie), np.uint64)
            for k, p in enumerate(self.trie):
                v = 0
                for c in p:
                    v = (v * int(_B) + ord(c) + 1) & 0xFFFFFFFFFFFFFFFF
                h[k] = v
            h *= _GOLDEN
        order = np.argsort(h)
        self.hashes, self.ids = h[order], np.fromiter(self.trie.values(), np.int32, len(h))[order]
        if (self.hashes[1:] == self.hashes[:-1]).any():
            raise ValueError("two pieces share a hash")
        #: Where the hashes with given leading bits begin, and how many share them at most.
        self.begins = np.searchsorted(self.hashes, np.arange(1 << LEADING, dtype=np.uint64) << np.uint64(64 - LEADING)).astype(np.int32)
        self.crowd = int(np.bincount((self.hashes >> np.uint64(64 - LEADING)).astype(np.int64)).max())
        self.chunks = re.compile(r" *[^ \n]+|\n| +").findall

    def _arcs(self, chunks: list[str]):
        """(chunk, start, end, id or -1 - code point) of all arcs, sorted by (chunk, end)."""
        cp = np.frombuffer("".join(chunks).encode("utf-32-le"), "<u4").astype(np.uint64)
        size = np.fromiter(map(len, chunks), np.int64, len(chunks))
        stop = np.repeat(np.cumsum(size), size)
        at = np.arange(len(cp))
        found, h, length, known = [], np.zeros(len(cp), np.uint64), 0, np.zeros(len(cp), bool)
        with np.errstate(over="ignore"):
            while len(at):
                h = h * _B + cp[at + length] + np.uint64(1)
                length += 1
                mixed = h * _GOLDEN
                k = np.minimum(self.begins[mixed >> np.uint64(64 - LEADING)], len(self.hashes) - 1)
                for _ in range(self.crowd - 1):
                    k += (self.hashes[k] < mixed) & (k < len(self.hashes) - 1)
                hit = self.hashes[k] == mixed
                at, h, i = at[hit], h[hit], self.ids[k[hit]]
                piece = i >= 0
                found.append((at[piece], np.full(piece.sum(), length), i[piece].astype(np.int64)))
                if length == 1:
                    known[at[piece]] = True
                on = (at + length < stop[at]) if length < self.longest else np.zeros(len(at), bool)
                at, h = at[on], h[on]
        lone = np.flatnonzero(~known)
        found.append((lone, np.ones(len(lone), np.int64), -1 - cp[lone].astype(np.int64)))
        start, length, ids = (np.concatenate(x) for x in zip(*found, strict=True))
        chunk = np.repeat(np.arange(len(chunks)), size)[start]
        first = np.cumsum(size) - size
        order = np.argsort(start + length, kind="stable")
        start = start - first[chunk]
        end = start + length
        return chunk[order], start[order], end[order], ids[order], size

    def _group(self, chunks: list[str], which: np.ndarray, seeds: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """Ids of all occurrences (``which`` chunk each, ``seeds`` each) end to end, and the number of arcs of each occurrence."""
        chunk, start, end, ids, size = self._arcs(chunks)
        width = int(size.max()) + 1
        w = np.where(ids >= 0, self.weight[np.maximum(ids, 0)], self.rare)
        total = np.zeros((len(chunks), width))
        total[:, 0] = 1.0
        by_end = np.argsort(end.astype(np.int16), kind="stable")
        cuts = np.searchsorted(end[by_end], np.arange(1, width + 1))
        for e in range(1, width):
            x = by_end[cuts[e - 1] : cuts[e]]
            w[x] *= total[chunk[x], start[x]]
            total[:, e] = np.bincount(chunk[x], w[x], len(chunks))
        # Cumulative shares of each position's arcs, on one rising scale: group number + share.
        node = chunk * width + end
        new = np.flatnonzero(np.r_[True, node[1:] != node[:-1]])
        group = np.zeros(len(chunks) * width, np.int64)
        group[node[new]] = np.arange(len(new))
        run = np.cumsum(w / total[chunk, end])
        base = np.r_[0.0, run[new[1:] - 1]]
        number = np.repeat(np.arange(len(new)), np.diff(np.r_[new, len(node)]))
        scale = number + np.minimum(run - base[number], 1.0)
        last = np.r_[new[1:], len(node)] - 1
        scale[last] = number[last] + 1.0
        live, pos, at, seed, steps, step = np.arange(len(which)), size[which], which * width, seeds, [], 0
        while len(live):
            g = group[at + pos]
            with np.errstate(over="ignore"):
                u = _uniform(seed + np.uint64(step + 1) * np.uint64(0xD1B54A32D192ED03))
            arc, want = new[g], g + u
            open_ = np.flatnonzero((scale[arc] <= want) & (arc < last[g]))
            while len(open_):
                here = arc[open_] + 1
                arc[open_] = here
                open_ = open_[(scale[here] <= want[open_]) & (here < last[g[open_]])]
            steps.append((live, arc))
            pos = start[arc]
            on = np.flatnonzero(pos)
            live, pos, at, seed = live[on], pos[on], at[on], seed[on]
            step += 1
        n = np.zeros(len(which), np.int64)
        for live, _ in steps:
            n[live] += 1
        at, out = np.cumsum(n), np.empty(int(n.sum()), np.int64)
        for k, (live, arc) in enumerate(steps):
            out[at[live] - 1 - k] = ids[arc]
        return out, n

    def _cuts(self, chunk: str) -> list[str]:
        """A long chunk between the positions that no piece spans; the parts are independent, and short ones join the others."""
        n, cuts = len(chunk), [0]
        for a in range(0, n, CUT_WINDOW):
            b, lead = min(n, a + CUT_WINDOW), max(0, a - self.longest)
            _, start, end, _, _ = self._arcs([chunk[lead : b + self.longest]])
            spanned = np.zeros(b + self.longest - lead + 2, np.int64)
            np.add.at(spanned, start + 1, 1)
            np.add.at(spanned, end, -1)
            inside = np.cumsum(spanned)[max(a, 1) - lead : b - lead]
            cuts += (np.flatnonzero(inside == 0) + max(a, 1)).tolist()
        return [chunk[i:j] for i, j in zip(cuts, [*cuts[1:], n], strict=True)]

    def _long(self, chunk: str, seed: np.uint64) -> list[int]:
        """One long chunk: forward sums with the logarithm of their scale, 16 bytes a character; the arcs into a drawn position are looked up again."""
        n, get, weight, rare = len(chunk), self.trie.get, self.weight, self.rare
        total, scale, log = array("d", bytes(8 * (n + 1))), array("d", bytes(8 * (n + 1))), 0.0
        total[0] = 1.0
        for i in range(n):
            a, far = total[i], min(n, i + self.longest) + 1
            if not 1e-120 < a < 1e120:
                for j in range(i, far):
                    total[j] /= a
                log += math.log(a)
                a = 1.0
            scale[i] = log
            single = False
            for j in range(i + 1, far):
                hit = get(chunk[i:j])
                if hit is None:
                    break
                if hit >= 0:
                    single |= j == i + 1
                    total[j] += a * weight[hit]
            if not single:
                total[i + 1] += a * rare
        draws, out, j = np.random.Generator(np.random.Philox(key=int(seed))).random, [], n
        while j > 0:
            arcs = [(s, hit, weight[hit]) for s in range(max(0, j - self.longest), j) if (hit := get(chunk[s:j], -1)) >= 0]
            if get(chunk[j - 1], -1) < 0:
                arcs.append((j - 1, -1 - ord(chunk[j - 1]), rare))
            arcs = [(s, hit, w * total[s] * math.exp(scale[s] - scale[j - 1])) for s, hit, w in arcs]
            r = draws() * sum(w for _, _, w in arcs)
            for s, got, w in arcs:
                if r < w:
                    break
                r -= w
            out.append(got)
            j = s
        return out[::-1]

    def encode_many(self, texts: list[str | None], keys: list) -> list[np.ndarray]:
        """Piece ids (int32) of each text; ``keys`` seed the draws."""
        index = _Numbers()
        occurrences, seeds, owners = [], [], []
        for k, (text, key) in enumerate(zip(texts, keys, strict=True)):
            if text:
                found = self.chunks(" " + text)
                if len(max(found, key=len)) > self.short:
                    found = [part for c in found for part in (self._cuts(c) if len(c) > self.short else (c,))]
                occurrences.append(np.fromiter(map(index.__getitem__, found), np.int64, len(found)))
                with np.errstate(over="ignore"):
                    seeds.append(_mixed(np.uint64(xxhash.xxh64_intdigest(f"{self.seed}:{key}")) + np.arange(1, len(found) + 1, dtype=np.uint64) * _GOLDEN))
                owners.append(k)
        out = [np.empty(0, np.int32) for _ in texts]
        if not occurrences:
            return out
        chunks = list(index)
        which, seed = np.concatenate(occurrences), np.concatenate(seeds)
        size = np.fromiter(map(len, chunks), np.int64, len(chunks))
        short = size <= self.short
        rank = np.cumsum(short) - 1
        mine = short[which]
        n = np.zeros(len(which), np.int64)
        ids, n_short = self._group([c for c, s in zip(chunks, short, strict=True) if s], rank[which[mine]], seed[mine]) if mine.any() else (np.empty(0, np.int64), n[:0])
        n[mine] = n_short
        rest = np.flatnonzero(~mine)
        if len(rest):
            long = [np.array(self._long(chunks[which[i]], seed[i]), np.int64) for i in rest]
            n[rest] = list(map(len, long))
            both = np.empty(int(n.sum()), np.int64)
            both[np.repeat(mine, n)], both[np.repeat(~mine, n)] = ids, np.concatenate(long)
            ids = both
        ends = np.cumsum(n)[np.cumsum(list(map(len, occurrences))) - 1]
        for k, part in zip(owners, np.split(ids, ends[:-1]), strict=True):
            out[k] = self._with_bytes(part)
        return out

    def _with_bytes(self, ids: np.ndarray) -> np.ndarray:
        """Arcs of characters without a piece (-1 - code point) become the ids of their UTF-8 bytes."""
        bad = ids < 0
        if not bad.any():
            return ids.astype(np.int32)
        codes = (-1 - ids[bad]).astype("<u4")
        raw = np.frombuffer(codes.tobytes().decode("utf-32-le").encode(), np.uint8)
        n = np.ones(len(ids), np.int64)
        n[bad] = 1 + (codes > 0x7F) + (codes > 0x7FF).astype(int) + (codes > 0xFFFF)
        out = np.empty(int(n.sum()), np.int32)
        where = np.repeat(bad, n)
        out[~where], out[where] = ids[~bad], self.byte_ids[raw]
        return out

    def encode(self, text: str | None, key) -> list[int]:
        return self.encode_many([text], [key])[0].tolist()


def bounded(batch: pa.RecordBatch, chars: int) -> Iterator[pa.RecordBatch]:
    """Slices of a batch of (key, text) that hold about ``chars`` bytes each, one row at least."""
    size, at, n = np.asarray(pa.compute.fill_null(pa.compute.binary_length(batch.column(1)), 0)), 0, 0
    for i, s in enumerate(size.tolist()):
        if n and n + s > chars:
            yield batch.slice(at, i - at)
            at, n = i, 0
        n += s
    if at < batch.num_rows:
        yield batch.slice(at)


def _encoder(shared, alpha: float, seed: int, key: str, keep_ids: bool, decode: bool, group_chars: int):
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        sampler, table = Sampler(shared.value, alpha, seed), shared.value.table()
        for batch in batches:
            for part in bounded(batch, group_chars):
                n, ids, digests, back = [], [], [], []
                texts = part.column(1).to_pylist()
                for x, got in zip(texts, sampler.encode_many(texts, part.column(0).to_pylist()), strict=True):
                    n.append(len(got))
                    ids.append(got)
                    digests.append(hashlib.sha256(got.tobytes()).hexdigest())
                    back.append(decode_ids(got.tolist(), table) == (x or "") if decode else None)
                columns = [part.column(0), pa.array(n, pa.int64()), pa.array(digests), pa.array(back, pa.bool_())]
                names = [key, "n_pieces", "ids_sha256", "lossless"]
                if keep_ids:
                    columns.append(pa.array(ids, pa.list_(pa.int32())))
                    names.append("ids")
                yield pa.RecordBatch.from_arrays(columns, names)
        del sampler, table
        release_memory()

    return run


def encode(docs: DataFrame, key: str = "doc_id", text: str = "text", model: str = MODEL, alpha: float = ALPHA, seed: int = SEED, keep_ids: bool = True, decode: bool = True, group_chars: int = GROUP_CHARS) -> DataFrame:
    """``key, n_pieces, ids_sha256, lossless[, ids]`` per row; ``ids_sha256`` is over the ids as little-endian 32-bit integers,
    ``lossless`` says that decoding gave the text back. ``group_chars`` trades a worker's memory for time; results do not depend on it."""
    shared = Shared(docs.sparkSession, Pieces(model))
    rows = docs.select(key, text)
    schema = f"{key} {rows.dtypes[0][1]}, n_pieces long, ids_sha256 string, lossless boolean" + ", ids array<int>" * keep_ids
    return rows.mapInArrow(_encoder(shared, alpha, seed, key, keep_ids, decode, group_chars), schema)


def decode(encoded: DataFrame, key: str = "doc_id", ids: str = "ids", model: str = MODEL) -> DataFrame:
    """``key, text`` of rows that hold piece ids (null ids: null text)."""
    shared = Shared(encoded.sparkSession, Pieces(model))
    rows = encoded.select(key, ids)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        table = shared.value.table()
        for batch in batches:
            texts = [None if (x := v.as_py()) is None else decode_ids(x, table) for v in batch.column(1)]
            yield pa.RecordBatch.from_arrays([batch.column(0), pa.array(texts, pa.string())], [key, "text"])

    return rows.mapInArrow(run, f"{key} {rows.dtypes[0][1]}, text string")
