"""Byte-level BPE encoding over overlapping chunks, and decoding.

Every text is cut into chunks that overlap. Each chunk is pre-tokenised and its pre-tokens are merged by
rank, independently of the others. The pattern looks only forward, so from a place where two neighbouring
chunks both end a pre-token their cuts agree: there the chunks are stitched and the ids of one take over
from those of the other. Decoding concatenates raw bytes.

Chunks of one long text are scanned and merged in several tasks; what stitches them sees their ids pass in
order and only hashes and appends them.
"""

from __future__ import annotations

import base64
import functools
import hashlib
import heapq
import struct
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
import regex
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import per_document

CHUNK_CHARS, OVERLAP_CHARS = 4_096, 128
#: Chunks of texts beyond so many characters are scanned in tasks of their own, and are of this size.
SPREAD_CHARS, PART_CHARS = 2_000_000, 262_144
#: Pre-tokens whose ids a worker remembers, and the longest of them.
REMEMBERED, REMEMBERED_CHARS = 400_000, 64
SCHEMA = "doc_id long, n_tokens long, ids_sha256 string, decoded_sha256 string, ids binary"
_PARTS = "key string, part int, n_chars long, text string"
_SCANNED = f"{_PARTS}, cuts binary, counts binary, ids binary"
_JOINED = "key string, n_tokens long, ids_sha256 string, decoded_sha256 string, ids binary"


class Merges(dict):
    """Ids (little-endian uint32 bytes) of a pre-token: pairs of neighbours are merged, lowest rank first, leftmost of equals."""

    def __init__(self, ranks: dict[bytes, int]):
        super().__init__()
        self.ranks = ranks

    def __missing__(self, token: str) -> bytes:
        raw = token.encode("utf-8", "replace")
        whole = self.ranks.get(raw)
        if whole is not None:
            ids = whole.to_bytes(4, "little")
        else:
            found = self.merged(raw)
            ids = struct.pack(f"<{len(found)}I", *found)
        if len(token) <= REMEMBERED_CHARS:
            if len(self) >= REMEMBERED:
                self.clear()
            self[token] = ids
        return ids

    @functools.cached_property
    def _pairs(self) -> tuple[np.ndarray, np.ndarray]:
        """Sorted pairs of ids (left * 2**32 + right) that make a token, and its id."""
        get = self.ranks.get
        made = [((x << 32) | y, r) for raw, r in self.ranks.items() for i in range(1, len(raw)) if (x := get(raw[:i])) is not None and (y := get(raw[i:])) is not None]
        keys, ids = np.array(made, np.int64).reshape(-1, 2).T
        order = np.argsort(keys)
        return keys[order], ids[order]

    def learn(self, tokens: list[str]) -> None:
        """Merges all short pre-tokens not yet known together: one merge of each in a step."""
        new = [t for t in set(tokens) if t not in self and len(t) <= REMEMBERED_CHARS]
        raws = [t.encode("utf-8", "replace") for t in new]
        if len(self) + len(new) > REMEMBERED:
            self.clear()
        todo = []
        for t, raw in zip(new, raws, strict=True):
            if (whole := self.ranks.get(raw)) is not None:
                self[t] = whole.to_bytes(4, "little")
            else:
                todo.append((t, raw))
        for a in range(0, len(todo), 1 << 16):
            part = todo[a : a + (1 << 16)]
            self.update(zip((t for t, _ in part), self.merged_together([raw for _, raw in part]), strict=True))

    def merged_together(self, raws: list[bytes]) -> list[bytes]:
        keys, made = self._pairs
        none = np.int64(1 << 40)
        byte_id = np.array([self.ranks[bytes([b])] for b in range(256)], np.int64)
        ids = byte_id[np.frombuffer(b"".join(raws), np.uint8)]
        word = np.repeat(np.arange(len(raws)), [len(r) for r in raws])
        out_ids, out_word = [], []

        def rank(at: np.ndarray) -> np.ndarray:
            """Rank of the pair that begins at a place, of active words."""
            after = np.minimum(at + 1, len(ids) - 1)
            pair = (ids[at] << 32) | ids[after]
            spot = np.minimum(np.searchsorted(keys, pair), len(keys) - 1)
            return np.where((after > at) & (word[after] == word[at]) & (keys[spot] == pair), made[spot], none)

        ranks = rank(np.arange(len(ids)))
        while len(ids):
            begin = np.flatnonzero(np.concatenate([[True], word[1:] != word[:-1]]))
            least = np.minimum.reduceat(ranks, begin)
            sizes = np.diff(np.append(begin, len(ids)))
            done = np.repeat(least == none, sizes)
            if done.any():
                out_ids.append(ids[done])
                out_word.append(word[done])
                ids, word, ranks = ids[~done], word[~done], ranks[~done]
                least, sizes = least[least < none], sizes[least < none]
                if not len(ids):
                    break
            hit = np.flatnonzero(ranks == np.repeat(least, sizes))
            hit = hit[np.concatenate([[True], word[hit[1:]] != word[hit[:-1]]])]  # the leftmost of each word
            ids[hit] = ranks[hit]
            keep = np.ones(len(ids), bool)
            keep[hit + 1] = False
            ids, word, ranks = ids[keep], word[keep], ranks[keep]
            hit = hit - np.arange(len(hit))
            ranks[hit] = rank(hit)
            before = hit[hit > 0] - 1
            ranks[before] = rank(before)
        order = np.argsort(np.concatenate(out_word), kind="stable") if out_word else []
        flat = np.concatenate(out_ids)[order].astype("<u4").tobytes() if out_word else b""
        ends = 4 * np.cumsum(np.bincount(np.concatenate(out_word), minlength=len(raws))) if out_word else []
        return [flat[x:y] for x, y in zip([0, *ends[:-1]], ends, strict=True)] if out_word else []

    def merged(self, raw: bytes) -> list[int]:
        """A heap of candidate pairs over a linked list of pieces, so a piece of n bytes takes about n log n steps."""
        ranks, n = self.ranks, len(raw)
        end, after, before = list(range(1, n + 1)), list(range(1, n + 1)), list(range(-1, n - 1))
        heap = [(r, i, i + 2) for i in range(n - 1) if (r := ranks.get(raw[i : i + 2])) is not None]
        heapq.heapify(heap)
        while heap:
            _, i, stop = heapq.heappop(heap)
            j = after[i]
            if end[i] == 0 or j >= n or end[j] != stop:  # one of the two has been merged otherwise
                continue
            end[i], after[i], end[j] = stop, after[j], 0
            if after[j] < n:
                before[after[j]] = i
            for a, b in ((before[i], i), (i, after[i])):
                if a >= 0 and b < n and (r := ranks.get(raw[a : end[b]])) is not None:
                    heapq.heappush(heap, (r, a, end[b]))
        return [ranks[raw[i : end[i]]] for i in range(n) if end[i]]


class Codec:
    """Encodes and decodes with a rank file; ``chunk`` and ``overlap`` are in characters.

    ``overlap`` must be more than twice what the pattern looks ahead beyond a pre-token, and the pattern must leave
    no character out.
    """

    def __init__(self, rank_file: str, pattern: str, chunk: int = CHUNK_CHARS, overlap: int = OVERLAP_CHARS):
        with open(rank_file, "rb") as lines:
            ranks = {base64.b64decode(a): int(b) for a, b in (line.split() for line in lines if line.strip())}
        self.merges = Merges(ranks)
        self.bytes_of = {i: b for b, i in ranks.items()}
        self.pattern = regex.compile(pattern)
        self.chunk, self.overlap = chunk, overlap

    def chunks(self, n: int) -> list[tuple[int, int]]:
        """Where the chunks of a text of n characters begin and stop, overlaps included."""
        return [(max(0, a - self.overlap), min(n, a + self.chunk + self.overlap)) for a in range(0, max(n - self.overlap, 1), self.chunk)]

    def scan(self, text: str, sure: int, tokens: list[str] | None = None) -> tuple[np.ndarray, np.ndarray, bytes]:
        """(ends of the pre-tokens up to ``sure``, their numbers of ids, all ids) of a chunk."""
        if tokens is None:
            tokens = self.pattern.findall(text)
            self.merges.learn(tokens)
        cuts = np.cumsum(np.fromiter(map(len, tokens), np.int64, len(tokens)))
        tokens = tokens[: int(np.searchsorted(cuts, sure, "right"))]
        found = list(map(self.merges.__getitem__, tokens))
        return cuts[: len(tokens)], np.fromiter(map(len, found), np.int64, len(found)) >> 2, b"".join(found)

    def sure(self, begin: int, stop: int, n: int) -> int:
        """How much of a chunk's cuts count: those in the last half of an overlap may depend on what follows."""
        return stop - begin if stop == n else stop - begin - self.overlap // 2

    def encode_many(self, texts: list[str]) -> list[bytes]:
        """Ids of each text: all chunks are pre-tokenised, what they hold is merged together, each text is stitched."""
        held = [[(a, text[a:b]) for a, b in self.chunks(len(text))] for text in texts]
        tokens = [[self.pattern.findall(part) for _, part in chunks] for chunks in held]
        self.merges.learn([t for chunks in tokens for part in chunks for t in part])
        out = []
        for text, chunks, found in zip(texts, held, tokens, strict=True):
            if len(chunks) == 1:  # nothing to stitch
                out.append(b"".join(map(self.merges.__getitem__, found[0])))
                continue
            n, stitch, ids = len(text), Stitch(self), []
            for (a, part), mine in zip(chunks, found, strict=True):
                ids += stitch.add(a, part, n, *self.scan(part, self.sure(a, a + len(part), n), mine))
            out.append(b"".join(ids))
        return out

    def encode(self, text: str) -> list[int]:
        return np.frombuffer(self.encode_many([text])[0], "<u4").tolist()

    def decode(self, ids: list[int]) -> bytes:
        return b"".join(map(self.bytes_of.__getitem__, ids))


class Stitch:
    """Joins the scans of neighbouring chunks of one text, given in order, where their cuts meet.

    Where no sure cut of the text so far is a cut of the next chunk, as inside one huge pre-token, what follows
    the last sure cut is scanned again, each time only after it has doubled. Holds the text since that cut.
    """

    def __init__(self, codec: Codec):
        self.codec = codec
        self.at, self.tail, self.size, self.failed = 0, [], 0, 0  # the last cut handed out, the text after it as pieces
        self.none = (np.zeros(0, np.int64), np.zeros(0, np.int64), b"")
        self.cuts, self.counts, self.ids = self.none

    def _take(self, to: int) -> list[bytes]:
        """The ids up to the cut ``to``; the text up to there is forgotten."""
        k = int(np.searchsorted(self.cuts, to, "right"))
        out = [self.ids[: 4 * int(self.counts[:k].sum())]] if k else []
        if to > self.at:
            rest = "".join(self.tail)[to - self.at :]
            self.at, self.tail, self.size, self.failed = to, [rest], len(rest), 0
        return out

    def add(self, begin: int, text: str, n: int, cuts: np.ndarray, counts: np.ndarray, ids: bytes) -> list[bytes]:
        """Takes a chunk that begins at ``begin``; returns ids that are sure now."""
        stop, out = begin + len(text), []
        fresh = text[self.at + self.size - begin :]
        self.tail.append(fresh)
        self.size += len(fresh)
        cuts = cuts + begin
        if begin:
            common = np.intersect1d(self.cuts, cuts, assume_unique=True)
            meet = int(common[-1]) if len(common) else None
            out += self._take(int(self.cuts[-1]) if meet is None and len(self.cuts) else meet or self.at)
            if meet is not None:
                k = int(np.searchsorted(cuts, meet, "right"))
                cuts, ids, counts = cuts[k:], ids[4 * int(counts[:k].sum()) :], counts[k:]
            elif stop == n or self.size >= 2 * self.failed:
                body = "".join(self.tail)
                cuts, counts, ids = self.codec.scan(body, self.codec.sure(self.at, stop, n))
                cuts, self.failed = cuts + self.at, 0 if len(cuts) else self.size
            else:
                cuts, counts, ids = self.none
        self.cuts, self.counts, self.ids = cuts, counts, ids
        if stop == n and len(cuts):
            out += self._take(int(cuts[-1]))
        return out


@functools.lru_cache(4)
def codec(rank_file: str, pattern: str, chunk: int = CHUNK_CHARS, overlap: int = OVERLAP_CHARS) -> Codec:
    return Codec(rank_file, pattern, chunk, overlap)


def _digests(c: Codec, packed: bytes) -> tuple[int, str, str]:
    ids = np.frombuffer(packed, "<u4")
    decoded = hashlib.sha256()
    for a in range(0, len(ids), 1 << 18):
        decoded.update(c.decode(ids[a : a + (1 << 18)].tolist()))
    return len(ids), hashlib.sha256(packed).hexdigest(), decoded.hexdigest()


def _arrow(schema: str) -> pa.Schema:
    from pyspark.sql.pandas.types import to_arrow_schema
    from pyspark.sql.types import _parse_datatype_string

    return to_arrow_schema(_parse_datatype_string(schema))


def _batch(rows: list[tuple], schema: pa.Schema) -> pa.RecordBatch:
    return pa.RecordBatch.from_arrays([pa.array(list(x), f.type) for x, f in zip(zip(*rows, strict=True), schema, strict=True)], schema=schema)


def _spread(docs: DataFrame, rank_file: str, pattern: str, overlap: int, part_chars: int) -> DataFrame:
    """``_JOINED`` rows of the distinct long texts of ``docs(key, text)``: chunks scanned in parallel, stitched in order."""
    make = functools.partial(codec, rank_file, pattern, part_chars, overlap)
    parts, scanned, joined = map(_arrow, (_PARTS, _SCANNED, _JOINED))

    def cut(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for key, text in zip(*(x.to_pylist() for x in batch.columns), strict=True):
                for i, (a, b) in enumerate(make().chunks(len(text))):
                    yield _batch([(key, i, len(text), text[a:b])], parts)

    def scan(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        c = make()
        for batch in batches:
            for key, i, n, text in zip(*(x.to_pylist() for x in batch.columns), strict=True):
                begin = max(0, i * part_chars - overlap)
                cuts, counts, ids = c.scan(text, c.sure(begin, begin + len(text), n))
                yield _batch([(key, i, n, text, cuts.tobytes(), counts.tobytes(), ids)], scanned)

    def join(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        c, last, stitch, out = make(), None, Stitch(make()), []
        for batch in batches:
            for key, i, n, text, cuts, counts, ids in zip(*(x.to_pylist() for x in batch.columns), strict=True):
                if key != last:
                    if last is not None:
                        packed = b"".join(out)
                        yield _batch([(last, *_digests(c, packed), packed)], joined)
                    last, stitch, out = key, Stitch(c), []
                out += stitch.add(max(0, i * part_chars - overlap), text, n, np.frombuffer(cuts, np.int64), np.frombuffer(counts, np.int64), ids)
        if last is not None:
            packed = b"".join(out)
            yield _batch([(last, *_digests(c, packed), packed)], joined)

    rows = docs.dropDuplicates(["key"]).mapInArrow(cut, _PARTS).repartition("key", "part").mapInArrow(scan, _SCANNED)
    return rows.repartition("key").sortWithinPartitions("key", "part").mapInArrow(join, _JOINED)


def encode_documents(docs: DataFrame, rank_file: str, pattern: str, chunk: int = CHUNK_CHARS, overlap: int = OVERLAP_CHARS, spread: int = SPREAD_CHARS, part_chars: int = PART_CHARS) -> DataFrame:
    """One row per document: its ids (little-endian uint32 bytes), their count, and digests of ids and decoded bytes.

    Null text counts as empty: no ids, digests of nothing. Other columns of ``docs`` are ignored; repeated
    rows are encoded one by one. Chunks of texts of up to ``spread`` characters are scanned one after another
    where the text is; those of longer ones, in chunks of ``part_chars``, in tasks of their own, each text once.
    ``rank_file`` must be readable on every executor (an installed library's file).
    """

    def kernel(cols: dict[str, list]) -> dict[str, list]:
        c = codec(rank_file, pattern, chunk, overlap)
        packed = c.encode_many(cols["text"])
        n_tokens, ids_sha256, decoded = zip(*(_digests(c, x) for x in packed), strict=True)
        return {"doc_id": cols["doc_id"], "n_tokens": n_tokens, "ids_sha256": ids_sha256, "decoded_sha256": decoded, "ids": packed}

    rows = docs.select("doc_id", "text")
    long = F.length(F.coalesce("text", F.lit(""))) > spread
    far = rows.where(long).select(F.md5(F.col("text").cast("binary")).alias("key"), "doc_id", "text")
    found = far.select("key", "doc_id").join(_spread(far.select("key", "text"), rank_file, pattern, overlap, part_chars), "key").drop("key")
    return per_document(rows.where(~long), kernel, SCHEMA).unionByName(found)


def decode_documents(encoded: DataFrame, rank_file: str, pattern: str) -> DataFrame:
    """Rows (doc_id, text) from ``ids``; bytes that aren't UTF-8 are replaced."""

    schema = _arrow("doc_id long, text string")

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        c = codec(rank_file, pattern)
        for batch in batches:
            for doc, ids in zip(*(x.to_pylist() for x in batch.columns), strict=True):
                yield _batch([(doc, c.decode(np.frombuffer(ids or b"", "<u4").tolist()).decode("utf-8", "replace"))], schema)

    return encoded.select("doc_id", "ids").mapInArrow(run, "doc_id long, text string")
