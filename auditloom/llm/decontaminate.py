"""Benchmark decontamination by greedy string tiling.

Runs of ``least`` words are the seeds, and documents and test items meet in a join on them. Of an item's
seeds only the key ones take part: its most widespread seeds are left out as long as they alone cover too few
of its words to decide, so a prompt that all items begin with pairs nothing, and no pair is lost. Candidate
pairs are tiled: the longest common run of unmarked words, found by Karp-Rabin hashes, is marked in both
texts, again and again until no run of ``least`` words is left. The share of the item's words under tiles
decides, so passages in another order count as well.

Texts are named by their digests: what is found of a text holds for every row with that text.
"""

from __future__ import annotations

import heapq
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from .common import cut, per_document
from .kernels import Words, mix

LEAST_WORDS, COVERAGE = 5, 0.5
#: Documents send only seeds that pass a sieve of so many bits at most, which are set for the key seeds.
SIEVE_BITS = 24
#: Key seeds, candidates and finds are broadcast up to so many rows (of about 50 bytes), beyond that exchanged.
BROADCAST_ROWS = 300_000
#: Pairs of equal windows that are looked at in one step.
STEP_PAIRS = 1_000_000
_TILED = "digest string, item string, coverage double, n_tiles long, tiled_words long, item_words long, tiles array<struct<doc_at:int,item_at:int,words:int>>"
_BASE = np.uint64(0xD6E8FEB86659FD93)


def _windows(tokens: np.ndarray, n: int) -> np.ndarray:
    """Karp-Rabin hashes of all windows of n words."""
    if len(tokens) < n:
        return np.zeros(0, np.uint64)
    h, powers = np.zeros(len(tokens) - n + 1, np.uint64), tokens.astype(np.uint64) + np.uint64(2)
    done, width, power, left = 0, 1, np.array([_BASE]), n
    while left:  # rolls windows of 1, 2, 4, ... words together: the binary digits of n pick those that make n
        if left & 1:
            h = h * power + powers[done : done + len(h)]
            done += width
        left >>= 1
        if left:
            powers = powers[:-width] * power + powers[width:]
            width, power = width * 2, power * power
    return mix(h)


def _matches(item: np.ndarray, text: np.ndarray, least: int) -> Iterator[tuple[int, int, int]]:
    """All (item place, text place, words) of equal runs that can't be made longer; words are compared, not only hashes."""
    a, b = _windows(item, least), _windows(text, least)
    order = np.argsort(a, kind="stable")
    low, high = np.searchsorted(a[order], b, "left"), np.searchsorted(a[order], b, "right")
    places = np.flatnonzero(high > low)
    sums = np.cumsum((high - low)[places])
    steps = np.searchsorted(sums, np.arange(STEP_PAIRS, sums[-1] + STEP_PAIRS, STEP_PAIRS)) + 1 if len(sums) else []
    begin = 0
    for stop in steps:
        part = places[begin:stop]
        begin = stop
        size = (high - low)[part]
        j = np.repeat(part, size)
        i = order[np.repeat(low[part], size) + np.arange(len(j)) - np.repeat(np.cumsum(size) - size, size)]
        head = (i == 0) | (j == 0) | (item[i - 1] != text[j - 1])
        i, j = i[head], j[head]
        length, on = np.zeros(len(i), np.int64), np.arange(len(i))
        while len(on):
            x, y = i[on] + length[on], j[on] + length[on]
            inside = (x < len(item)) & (y < len(text))
            on, x, y = on[inside], x[inside], y[inside]
            on = on[item[x] == text[y]]
            length[on] += 1
        keep = length >= least
        yield from zip(i[keep].tolist(), j[keep].tolist(), length[keep].tolist(), strict=True)


def tile(item: np.ndarray, text: np.ndarray, least: int = LEAST_WORDS) -> list[tuple[int, int, int]]:
    """Tiles (item place, text place, words), none overlapping another in either; longest first, then first in the item.

    Words are numbers; those of the text that the item lacks may all be -1. A match that overlaps a tile
    comes back as the parts of it that are still free.
    """
    in_item, in_text, out, free = np.zeros(len(item), bool), np.zeros(len(text), bool), [], len(item)
    heap = [(-m, i, j) for i, j, m in _matches(item, text, least)]
    heapq.heapify(heap)
    while heap and free >= least:
        m, i, j = heapq.heappop(heap)
        taken = in_item[i : i - m] | in_text[j : j - m]
        if not taken.any():
            in_item[i : i - m] = in_text[j : j - m] = True
            out.append((i, j, -m))
            free += m
            continue
        turn = np.flatnonzero(np.diff(np.concatenate([[True], taken, [True]]))).reshape(-1, 2)
        for x, y in turn[turn[:, 1] - turn[:, 0] >= least].tolist():
            heapq.heappush(heap, (x - y, i + x, j + x))
    return out


def _seeds(least: int):
    def kernel(cols: dict[str, list]) -> dict[str, list]:
        w = Words(cols["text"], plain=True)
        at, h = w.grams(least)
        doc = w.doc[at]
        names = np.array(cols["digest"], object)
        return {"item": names[doc], "seed": h.view(np.int64), "at": at - w.first[doc], "item_words": w.n_words[doc]}

    return kernel


def _key_seeds(least: int, coverage: float):
    """Of one item's seeds (rarest last): all but the first ones that cover less than ``coverage`` of its words."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            out: list[tuple[str, int]] = []
            for item, n, seeds in zip(*(x.to_pylist() for x in batch.columns), strict=True):
                hit, k = np.zeros(n, bool), 0
                for k, s in enumerate(seeds):
                    for at in s["places"]:
                        hit[at : at + least] = True
                    if hit.sum() >= coverage * n:
                        break
                out += [(item, s["seed"]) for s in seeds[k:]] if hit.sum() >= coverage * n else []
            yield pa.RecordBatch.from_arrays([pa.array([x for x, _ in out], pa.string()), pa.array([x for _, x in out], pa.int64())], names=["item", "seed"])

    return run


def _sent(least: int, sieve: np.ndarray, shift: int):
    def kernel(cols: dict[str, list]) -> dict[str, list]:
        w = Words(cols["text"], plain=True)
        at, h = w.grams(least)
        keep = sieve[(h >> np.uint64(shift)).astype(np.int64)]
        doc, h = w.doc[at[keep]], h[keep]
        order = np.lexsort((h, doc))
        doc, h = doc[order], h[order]
        new = np.concatenate([[True], (doc[1:] != doc[:-1]) | (h[1:] != h[:-1])]) if len(h) else np.zeros(0, bool)
        return {"digest": np.array(cols["digest"], object)[doc[new]], "seed": h[new].view(np.int64)}

    return kernel


def _tiled(least: int, coverage: float):
    def kernel(cols: dict[str, list]) -> dict[str, list]:
        out: dict[str, list] = {n: [] for n in ("digest", "item", "coverage", "n_tiles", "tiled_words", "item_words", "tiles")}
        both = [Words(cols[c], plain=True) for c in ("item_text", "text")]
        raw = [w.buf.tobytes() for w in both]
        for n, (digest, name) in enumerate(zip(cols["digest"], cols["item"], strict=True)):
            mine, theirs = ([r[a:b] for a, b in zip(w.starts[w.first[n] : w.first[n + 1]].tolist(), w.ends[w.first[n] : w.first[n + 1]].tolist(), strict=True)] for w, r in zip(both, raw, strict=True))
            numbers = {x: k for k, x in enumerate(mine)}
            tiles = tile(np.array([numbers[x] for x in mine], np.int64), np.array([numbers.get(x, -1) for x in theirs], np.int64), least)
            words = sum(m for _, _, m in tiles)
            if words >= coverage * len(mine):
                row = (digest, name, words / len(mine), len(tiles), words, len(mine), [{"doc_at": y, "item_at": x, "words": m} for x, y, m in tiles])
                for k, v in zip(out, row, strict=True):
                    out[k].append(v)
        return out

    return kernel


def _side(df: DataFrame) -> DataFrame:
    """A written table, broadcast if it is small."""
    return F.broadcast(df) if df.limit(BROADCAST_ROWS + 1).count() <= BROADCAST_ROWS else df


def _digest() -> Column:
    return F.md5(F.col("text").cast("binary")).alias("digest")


def _found(docs: DataFrame, benchmark: DataFrame, least: int, coverage: float) -> DataFrame:
    """``_TILED`` rows, one for each text and test item's text of which enough is tiled."""
    named = docs.where("text is not null").select(_digest(), "text")
    items = benchmark.where("text is not null").select(_digest(), "text").dropDuplicates(["digest"])
    seeds = per_document(items, _seeds(least), "item string, seed long, at int, item_words int").groupBy("item", "seed", "item_words").agg(F.collect_list("at").alias("places"))
    seeds = cut(seeds, "tiling-seeds")
    spread = seeds.groupBy("seed").agg(F.count("*").alias("items"))
    lists = seeds.join(spread, "seed").groupBy("item", "item_words").agg(F.sort_array(F.collect_list(F.struct("items", "seed", "places")), asc=False).alias("seeds"))
    keys = cut(lists.mapInArrow(_key_seeds(least, coverage), "item string, seed long"), "tiling-keys")
    bits = max(10, min(SIEVE_BITS, int(64 * keys.select("seed").distinct().count()).bit_length()))
    sieve = np.zeros(1 << bits, bool)
    slots = keys.select(F.expr(f"shiftrightunsigned(seed, {64 - bits})").alias("slot")).distinct().toArrow()  # at most 2 ** SIEVE_BITS numbers
    sieve[slots["slot"].to_numpy()] = True
    sent = per_document(named, _sent(least, sieve, 64 - bits), "digest string, seed long")
    pairs = cut(sent.join(_side(keys), "seed").select("digest", "item").distinct(), "tiling-pairs")
    full = named.join(_side(pairs), "digest").join(_side(items.select(F.col("digest").alias("item"), F.col("text").alias("item_text"))), "item")
    return cut(per_document(full.select("digest", "item", "text", "item_text"), _tiled(least, coverage), _TILED).dropDuplicates(["digest", "item"]), "tiling-found")


def contaminated(docs: DataFrame, benchmark: DataFrame, least: int = LEAST_WORDS, coverage: float = COVERAGE) -> DataFrame:
    """One row for each document and test item of which at least ``coverage`` of the words lie under tiles.

    Words are lower-cased (A-Z) and split at ASCII characters other than letters and digits. Null and empty
    texts match nothing, items of fewer than ``least`` words match nothing; repeated rows of either table give
    repeated results; other columns are ignored; an empty table on either side gives no rows.
    """
    found = _side(_found(docs, benchmark, least, coverage))
    names = benchmark.where("text is not null").select("item_id", F.md5(F.col("text").cast("binary")).alias("item"))
    hits = docs.where("text is not null").select("doc_id", _digest()).join(found, "digest")
    return hits.join(_side(names), "item").select("doc_id", "item_id", "coverage", "n_tiles", "tiled_words", "item_words", "tiles")


def clean(docs: DataFrame, benchmark: DataFrame, least: int = LEAST_WORDS, coverage: float = COVERAGE) -> DataFrame:
    """The rows of ``docs`` that ``contaminated`` pairs with no test item, each judged by its own text, whatever its doc_id."""
    bad = _found(docs, benchmark, least, coverage).select(F.col("digest").alias("__digest")).distinct()
    return docs.join(_side(bad), F.md5(F.col("text").cast("binary")) == F.col("__digest"), "left_anti")
