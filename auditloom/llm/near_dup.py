"""Near-duplicate classes by BagMinHash signatures, banding and exact multiset verification.

A text is a bag of five-word shingles. For every shingle, weight levels are grouped in dyadic blocks
(1, 2, 3-4, 5-8, ...); each block owns a Poisson process of points (arrival, component, level), a pure
function of shingle and block. A text with multiplicity w sees the points of levels up to w, and the least
arrival in each component is its signature: two texts agree in a component with probability equal to their
weighted Jaccard similarity. Processes are followed in arrival order only as far as a text needs to fill all
components, so the work is about m ln m points a text whatever its weights.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import STEP_CHARS, components, cut, per_document
from .kernels import Words, mix

SHINGLE_WORDS, SIMILARITY = 5, 0.8
#: A pair at the threshold shares none of the 32 bands with probability (1 - 0.8**5)**32, about 3e-6.
BANDS, ROWS = 32, 5
#: Buckets of up to so many rows are compared in full within one task, larger ones in pairs of blocks of so many.
BUCKET_ROWS = 1_024
#: Fingerprints of more than one in so many rows are hot: there are fewer of them than this number, so they are broadcast.
HOT_SHARE = 4_096
_ELEMENT = np.uint64((1 << 48) - 1)
_GOLDEN = np.uint64(0x9E3779B97F4A7C15)


def bags(words: Words, width: int = SHINGLE_WORDS) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """(text, shingle, multiplicity), sorted by text and shingle. A text of fewer words is one shingle."""
    at, h = words.grams(width)
    doc = words.doc[at]
    short = np.flatnonzero((words.n_words < width) & (words.n_words > 0))
    doc, h = np.concatenate([doc, short]), np.concatenate([h, words.whole()[short]])
    outs = []
    for low in range(0, len(words.n_words), 1 << 16):  # 16 bits of text number, 48 bits of shingle
        part = (doc >= low) & (doc < low + (1 << 16)) if len(words.n_words) > 1 << 16 else slice(None)
        key = np.sort(((doc[part] - low).astype(np.uint64) << np.uint64(48)) | (h[part] >> np.uint64(16)))
        new = np.flatnonzero(np.concatenate([[True], key[1:] != key[:-1]])) if len(key) else np.zeros(0, np.int64)
        outs.append(((key[new] >> np.uint64(48)).astype(np.int64) + low, key[new] & _ELEMENT, np.diff(np.append(new, len(key)))))
    return tuple(np.concatenate(x) for x in zip(*outs, strict=True)) if outs else (np.zeros(0, np.int64), np.zeros(0, np.uint64), np.zeros(0, np.int64))


def _times(n: int) -> np.uint64:
    return np.uint64(n * int(_GOLDEN) & (2**64 - 1))


def _uniform(seed: np.ndarray) -> np.ndarray:
    return ((mix(seed) >> np.uint64(11)).astype(np.float64) + 0.5) * 2.0**-53


def signatures(doc: np.ndarray, element: np.ndarray, weight: np.ndarray, n_docs: int, m: int) -> np.ndarray:
    """n_docs x m least arrivals; rows of texts without words stay infinite."""
    sig = np.full((n_docs, m), np.inf)
    total = np.bincount(doc, weight, n_docs)
    todo, margin = total > 0, np.log(m) + 3.0
    while todo.any():
        reach = margin / np.maximum(total, 1)
        flat = sig.reshape(-1)
        block, low, width = 0, 0, 1
        while True:
            use = np.flatnonzero(todo[doc] & (weight > low)) if block or not todo.all() else slice(None)
            d, w = doc[use], weight[use]
            if not len(d):
                break
            seed = mix(element[use] + _times(block + 1))
            x, far, k = np.zeros(len(d)), reach[d] * (m * width), 0
            while len(d):
                k += 1
                point = mix(seed + _times(k))
                # The upper 44 bits give the arrival, the lower 20 the component.
                x = x - np.log(((point >> np.uint64(20)).astype(np.float64) + 0.5) * 2.0**-44)
                live = np.flatnonzero(x <= far)
                d, seed, x, far, point = d[live], seed[live], x[live], far[live], point[live]
                component = (((point & np.uint64((1 << 20) - 1)) * np.uint64(m)) >> np.uint64(20)).astype(np.int64)
                place, arrival = d * m + component, x / (m * width)
                if width > 1:
                    w = w[live]
                    seen = low + 1 + (_uniform(point ^ np.uint64(0x5851F42D4C957F2D)) * width).astype(np.int64) <= w
                    place, arrival = place[seen], arrival[seen]
                np.minimum.at(flat, place, arrival)
            block, low, width = block + 1, low + width, low + width
        todo &= ~np.isfinite(sig).all(axis=1)
        margin *= 2
    return sig


def _bands(cols: dict[str, list]) -> dict[str, list]:
    w = Words(cols["text"], plain=True)
    doc, element, weight = bags(w)
    n = len(cols["text"])
    bits = signatures(doc, element, weight, n, BANDS * ROWS).view(np.uint64).reshape(n, BANDS, ROWS)
    key = np.arange(1, BANDS + 1, dtype=np.uint64) * _GOLDEN
    for r in range(ROWS):
        key = mix(key[None, :] ^ bits[:, :, r] if r == 0 else key ^ bits[:, :, r])
    key = key.view(np.int64)
    flat = pa.ListArray.from_arrays(pa.array(np.arange(n + 1) * BANDS, pa.int32()), pa.array(key.reshape(-1)))
    return {"doc_id": cols["doc_id"], "digest": cols["digest"], "n_words": w.n_words, "fp": w.whole().view(np.int64), "bands": flat}


def similarity(a: tuple[np.ndarray, np.ndarray], b: tuple[np.ndarray, np.ndarray]) -> float:
    """Weighted Jaccard of two bags (sorted shingles, multiplicities)."""
    _, i, j = np.intersect1d(a[0], b[0], assume_unique=True, return_indices=True)
    both = np.minimum(a[1][i], b[1][j]).sum()
    return float(both / max(1, a[1].sum() + b[1].sum() - both))


def _verify(least: float):
    def kernel(cols: dict[str, list]) -> dict[str, list]:
        """Rows hold a leader's text and a member's text; equal leaders often follow one another."""
        texts: dict[str, int] = {}
        index = [(texts.setdefault(a or "", len(texts)), texts.setdefault(b, len(texts))) for a, b in zip(cols["leader_text"], cols["text"], strict=True)]
        w = Words(list(texts), plain=True)
        doc, element, weight = bags(w)
        cuts = np.searchsorted(doc, np.arange(len(texts) + 1))
        bag = [(element[cuts[i] : cuts[i + 1]], weight[cuts[i] : cuts[i + 1]]) for i in range(len(texts))]
        return {"leader": cols["leader"], "doc": cols["doc"], "ok": [similarity(bag[i], bag[j]) >= least for i, j in index]}

    return kernel


def _judged(pairs: DataFrame, texts: DataFrame, least: float) -> DataFrame:
    sides = texts.select(F.col("doc_id").alias("doc"), "text")
    full = pairs.join(sides, "doc").join(texts.select(F.col("doc_id").alias("leader"), F.col("text").alias("leader_text")), "leader")
    return cut(per_document(full.select("leader", "doc", "text", "leader_text"), _verify(least), "leader long, doc long, ok boolean"), "near-judged")


def _elements(texts: list[str]) -> list[np.ndarray]:
    """Bags as sets: the n-th copy of a shingle is an element of its own, so overlaps of sets are those of bags."""
    doc, element, weight = bags(Words(texts, plain=True))
    copy = np.arange(weight.sum()) - np.repeat(np.cumsum(weight) - weight, weight)
    flat = mix(np.repeat(element, weight) + copy.astype(np.uint64) * _GOLDEN)
    cuts = np.concatenate([[0], np.cumsum(weight)])[np.searchsorted(doc, np.arange(len(texts) + 1))]
    return np.split(flat, cuts[1:-1])


def bridges(sets: list[np.ndarray], labels: list[int], least: float) -> list[tuple[int, int]]:
    """Pairs of places that join different labels, few but enough: all pairs of a bounded bucket are compared."""
    size = np.array([len(x) for x in sets])
    names, inverse, count = np.unique(np.concatenate(sets), return_inverse=True, return_counts=True)
    column = np.cumsum(count > 1) - 1
    row, col = np.repeat(np.arange(len(sets)), size), column[inverse]
    keep = count[inverse] > 1
    row, col = row[keep], col[keep]
    order = np.argsort(col, kind="stable")
    row, col = row[order], col[order]
    width = max(64, 4_000_000 // len(sets))
    overlap = np.zeros((len(sets), len(sets)), np.float32)
    for low in range(0, int(col[-1]) + 1 if len(col) else 0, width):
        a, b = np.searchsorted(col, (low, low + width))
        part = np.zeros((len(sets), min(width, int(col[b - 1]) - low + 1)), np.float32)
        part[row[a:b], col[a:b] - low] = 1
        overlap += part @ part.T
    label = np.array(labels)
    alike = (overlap >= least * (size[:, None] + size[None, :] - overlap)) & (label[:, None] != label[None, :])
    root: dict[int, int] = {}

    def find(x: int) -> int:
        while root.get(x, x) != x:
            x = root[x]
        return x

    out = []
    for i, j in np.argwhere(np.triu(alike, 1)).tolist():
        x, y = sorted((find(labels[i]), find(labels[j])))
        if x != y:
            root[y] = x
            out.append((i, j))
    return out


def _bridged(least: float):
    schema = pa.schema([("a", pa.int64()), ("b", pa.int64())])

    def settle(rows: list[tuple[int, int, int, str]]) -> pa.RecordBatch:
        texts: dict[str, int] = {}
        place = [texts.setdefault(r[3], len(texts)) for r in rows]
        sets = _elements(list(texts))
        found = []
        begin = 0
        for i in range(1, len(rows) + 1):
            if i == len(rows) or rows[i][0] != rows[begin][0]:
                mine = rows[begin:i]
                found += [(mine[x][1], mine[y][1]) for x, y in bridges([sets[p] for p in place[begin:i]], [r[2] for r in mine], least)]
                begin = i
        rows.clear()
        return pa.RecordBatch.from_arrays([pa.array([f[n] for f in found], pa.int64()) for n in (0, 1)], schema=schema)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        rows: list[tuple[int, int, int, str]] = []
        held = 0
        for batch in batches:
            for row in zip(*(batch.column(n).to_pylist() for n in ("key", "doc", "label", "text")), strict=True):
                if held > STEP_CHARS and row[0] != rows[-1][0]:
                    yield settle(rows)
                    held = 0
                rows.append(row)
                held += len(row[3])
        if rows:
            yield settle(rows)

    return run


def _heads(keyed: DataFrame) -> DataFrame:
    return keyed.groupBy("key").agg(F.min("doc").alias("leader"), F.max("doc").alias("last"), F.count("*").alias("size")).where("leader < last").select("key", "leader", "size")


def _shares(open_: DataFrame, bounded: int) -> DataFrame:
    """Rows (key, doc, label), ``key`` naming a task: any two of a bucket that may need comparing meet in one task at least.

    A bucket of at most ``bounded`` rows is one task. A larger one is dealt into blocks of about so many rows, those
    of the members outside its main class first. Each pair of blocks is a task, but for pairs of the main class alone.
    """
    size, others, main = F.col("size"), F.col("others"), F.col("label") == F.col("main")
    first = F.ceil(others / bounded).cast("int")
    rest = F.ceil((size - others) / bounded).cast("int")
    block = F.when(main, first + F.pmod(F.xxhash64("doc"), rest).cast("int")).otherwise(F.pmod(F.xxhash64("doc"), first).cast("int"))
    dealt = open_.select("key", "doc", "label", "size", main.alias("is_main"), first.alias("first"), (first + rest).alias("blocks"), block.alias("block"))
    # Blocks of the main class meet those before it only; there is one of them and one other block at least.
    against = F.filter(F.sequence(F.lit(0), F.when(F.col("is_main"), F.col("first")).otherwise(F.col("blocks")) - 1), lambda b: b != F.col("block"))
    pairs = F.transform(against, lambda b: F.xxhash64("key", F.least(b, F.col("block")), F.greatest(b, F.col("block"))))
    return dealt.select("doc", "label", F.explode(F.when(F.col("size") <= bounded, F.array(F.col("key"))).otherwise(pairs)).alias("key")).select("key", "doc", "label")


def near_duplicates(docs: DataFrame, least: float = SIMILARITY, bounded: int = BUCKET_ROWS) -> DataFrame:
    """Rows (doc_id, class_id, n_words), one per row of ``docs``; class_id is the least doc_id of the class.

    Words are lower-cased (A-Z) and split at ASCII characters other than letters and digits. Texts of the
    same words (a 64-bit fingerprint of them) share a class at once, whatever their number; only one of them goes on. In every band
    bucket the members are first verified, by exact weighted Jaccard of at least ``least``, against the
    bucket's leader, so candidates grow with the rows and not with their squares: a bucket of near copies is
    settled by that. Buckets whose members still are of several classes are compared in full, in one task
    each, if they have at most ``bounded`` rows, else in one task for each pair of blocks of so many rows; only
    members of a bucket's main class aren't compared with each other, as they are joined already. So every
    pair that shares a band is settled exactly. A row of a large bucket is sent once for each block that it meets.
    Rows are classed by their texts alone, whatever their doc_ids: a doc_id that names several texts is in the class
    of each, and a null one is in the class of its text (whose class_id is null if no member has a doc_id).
    Documents without words (null and empty texts) stay alone, each with its own doc_id as class_id.
    """
    digest = F.md5(F.col("text").cast("binary")).alias("digest")
    signed = cut(per_document(docs.select("doc_id", "text", digest), _bands, "doc_id long, digest string, n_words long, fp long, bands array<long>"), "near-signed")
    named = signed.where("n_words > 0")
    # Texts of the same words have the same signature; one of their rows, by doc_id and digest, is where the text is fetched.
    first = named.groupBy("fp").agg(F.min("doc_id").alias("least_id"), F.count("*").alias("copies"), F.min(F.struct("doc_id", "digest")).alias("rep"), F.first("bands").alias("bands"))
    first = cut(first.select("fp", "least_id", "copies", "rep.doc_id", "rep.digest", "bands"), "near-first")
    head = first.select(F.col("fp").alias("doc_id"), "bands")
    keyed = head.select(F.col("doc_id").alias("doc"), F.posexplode("bands").alias("band", "key"))
    led = cut(keyed.join(_heads(keyed), "key"), "near-led")
    wanted = first.join(led.select(F.col("doc").alias("fp")).distinct(), "fp").select("fp", F.col("doc_id").alias("rep_id"), F.col("digest").alias("rep_digest"))
    pool = docs.select("doc_id", "text", digest).join(wanted, F.col("doc_id").eqNullSafe(F.col("rep_id")) & (F.col("digest") == F.col("rep_digest")))
    texts = cut(pool.select(F.col("fp").alias("doc_id"), "text").dropDuplicates(["doc_id"]), "near-texts")
    judged = _judged(led.where("doc <> leader").select("leader", "doc").distinct(), texts, least)
    stars = judged.where("ok").select(F.col("leader").alias("a"), F.col("doc").alias("b"))
    label = components(stars, "near-stars")
    own = F.coalesce("class_id", "doc").alias("label")
    open_ = led.where("size > 2").join(label.withColumnRenamed("node", "doc"), "doc", "left").select("key", "doc", own)
    classes = open_.groupBy("key", "label").count()
    mixed = classes.groupBy("key").agg(F.max(F.struct("count", "label")).alias("main"), F.sum("count").alias("size"), F.count("*").alias("kinds")).where("kinds > 1")
    mixed = mixed.select("key", "size", F.col("main.label").alias("main"), (F.col("size") - F.col("main.count")).alias("others"))
    shares = _shares(cut(open_.join(mixed, "key"), "near-mixed"), bounded)
    tasks = shares.join(texts.withColumnRenamed("doc_id", "doc"), "doc").select("key", "doc", "label", "text")
    found = stars.union(cut(tasks.repartition("key").sortWithinPartitions("key").mapInArrow(_bridged(least), "a long, b long"), "near-bridges"))
    classes = cut(first.select("fp", "copies", "least_id").join(components(found, "near"), F.col("fp") == F.col("node"), "left").select("fp", "copies", "least_id", F.coalesce("class_id", "fp").alias("class")), "near-classes")
    merged = cut(classes.join(classes.groupBy("class").agg(F.min("least_id").alias("class_id")), "class").select("fp", "copies", "class_id"), "near-named")
    alone = signed.where("n_words = 0").select("doc_id", F.col("doc_id").alias("class_id"), "n_words")
    return _named(named.select("doc_id", "n_words", "fp"), merged).unionByName(alone)


def _named(rows: DataFrame, merged: DataFrame) -> DataFrame:
    """``rows`` with the class of their fingerprint; the many rows of a hot fingerprint stay where they are.

    Fewer than HOT_SHARE fingerprints can each hold more than one in HOT_SHARE rows, so that side of the first
    join is bounded at every size; the second join exchanges only fingerprints below that share.
    """
    least = rows.count() / HOT_SHARE
    hot = F.broadcast(merged.where(F.col("copies") > least).select("fp", "class_id"))
    rest = rows.join(hot.select("fp"), "fp", "left_anti").join(merged.where(F.col("copies") <= least).select("fp", "class_id"), "fp", "left")
    return rows.join(hot, "fp").unionByName(rest).select("doc_id", "class_id", "n_words")

