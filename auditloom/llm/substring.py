"""Substring deduplication over a token de Bruijn graph.

Every run of k words is an edge from its first k-1 words to its last k-1; edges that occur twice or more, in
one text or in several, are the repeated ones. Edges next to each other mostly share their minimizer (the
least hash among their runs of eight words), and equal edges always do. So a text is first compacted into
paths of edges with one minimizer, which travel together: to a bucket of that minimizer. There the repeated
edges are found, and the parts of paths that they make up come back as spans in source coordinates, are
joined to their texts and merged where they meet.

Three things keep buckets even. Eight-word runs that a sample finds in many texts are chosen as minimizers
only where nothing else is at hand, so the edges around a frequent passage go to the buckets of their rarer
words. Paths that a task has met twice are sent once and the copies are settled there, so what lies inside
the passage arrives once per task. And the number of buckets follows the input.
"""

from __future__ import annotations

import hashlib
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T

from .common import keyed_rows, per_document, steps
from .kernels import Words, covered, mix

K_WORDS = 35
#: Words in the runs of which minimizers are chosen (fewer where k is less).
MINIMIZER_WORDS = 8
#: Characters of input for each bucket: about a million edges.
BUCKET_CHARS = 6_000_000
#: Edges that a task gathers before it settles what it has met twice.
GATHER_EDGES = 1_000_000
#: Frequent runs are looked for in about this many texts, need so many of them, and are kept up to this number.
#: They decide only where edges meet, never which are repeated.
SAMPLE_TEXTS, FREQUENT_TEXTS, MAX_FREQUENT = 4_000, 4, 65_536
_PATHS = "bucket int, doc_id binary, start binary, size binary, minimizer binary, kind binary, low binary, high binary"
_BINARY = [x.split()[0] for x in _PATHS.split(", ")[1:]]
_SCHEMA = pa.schema([("bucket", pa.int32()), *((n, pa.binary()) for n in _BINARY)])
_SPANS = pa.schema([("doc_id", pa.int64()), ("start", pa.int32()), ("size", pa.int32())])
_RESULT = "doc_id long, n_words long, n_removed long, kept_sha256 string, kept_text string, paths array<struct<start:int,stop:int>>"
#: Kinds of paths sent: met once by its task, met twice or more, and the later copies of those.
ONCE, TWICE, COPY = 0, 1, 2


def _least(values: np.ndarray, width: int) -> np.ndarray:
    """Minimum of every ``width`` neighbours, by doubling."""
    have, out = 1, values
    while have < width:
        step = min(have, width - have)
        out = np.minimum(out[:-step], out[step:])
        have += step
    return out


def _paths(words: Words, k: int, frequent: np.ndarray) -> tuple[np.ndarray, ...]:
    """Edges of all texts, and (first edge, size, minimizer) of the paths that share a minimizer."""
    at, edge = words.grams(k)
    width = min(MINIMIZER_WORDS, k)
    place, h = words.grams(width)
    value = np.full(max(len(words.hashes), k), np.iinfo(np.uint64).max)
    late = np.zeros(len(h), np.uint64)
    if len(frequent):
        spot = np.minimum(np.searchsorted(frequent, h), len(frequent) - 1)
        late = (frequent[spot] == h).astype(np.uint64) << np.uint64(63)
    value[place] = (h >> np.uint64(1)) | late
    least = _least(value, k - width + 1)[at]
    head = np.ones(len(at), bool)
    head[1:] = (at[1:] != at[:-1] + 1) | (least[1:] != least[:-1])
    begin = np.flatnonzero(head)
    return at, edge, begin, np.diff(np.append(begin, len(at))), least[begin]


def _sent(buckets: int, k: int, frequent: np.ndarray):
    def settle(gathered: list[tuple[np.ndarray, ...]]) -> pa.RecordBatch:
        doc, start, size, least, mark = (np.concatenate(x) for x in zip(*(g[:5] for g in gathered), strict=True))
        edges = np.concatenate([g[5] for g in gathered])
        gathered.clear()
        offset = np.cumsum(size) - size
        _, first, which, count = np.unique(mark, return_index=True, return_inverse=True, return_counts=True)
        kind = np.full(len(doc), COPY, np.int8)
        kind[first] = np.where(count > 1, TWICE, ONCE)
        bucket = (mix(np.where(kind == COPY, doc.view(np.uint64), least)) % np.uint64(buckets)).astype(np.int32)
        order = np.argsort(bucket, kind="stable")
        bucket, doc, start, size, least, kind, offset = (x[order] for x in (bucket, doc, start, size, least, kind, offset))
        held = np.where(kind == COPY, 0, size)
        ends = np.cumsum(held)
        edges = edges[np.repeat(offset - (ends - held), held) + np.arange(ends[-1])]
        cuts = np.append(np.flatnonzero(np.concatenate([[True], bucket[1:] != bucket[:-1]])), len(bucket))
        edge_cuts = np.concatenate([[0], ends])[cuts]

        def pack(values: np.ndarray, at: np.ndarray = cuts) -> pa.Array:
            return pa.array([values[a:b].tobytes() for a, b in zip(at[:-1], at[1:], strict=True)], pa.binary())

        low, high = (edges >> np.uint64(16)).astype(np.uint32), (edges >> np.uint64(48)).astype(np.uint16)
        return pa.RecordBatch.from_arrays([pa.array(bucket[cuts[:-1]]), *map(pack, (doc, start, size.astype(np.int32), least, kind)), pack(low, edge_cuts), pack(high, edge_cuts)], schema=_SCHEMA)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        gathered: list[tuple[np.ndarray, ...]] = []
        total = 0
        for cols in steps(batches):
            w = Words(cols["text"])
            at, edge, begin, size, least = _paths(w, k, frequent)
            if not len(at):
                continue
            sums = np.concatenate([np.zeros(1, np.uint64), np.cumsum(edge)])
            mark = mix(sums[begin + size] - sums[begin] + mix(least + size.astype(np.uint64)))
            text = w.doc[at[begin]]
            gathered.append((np.array(cols["row"], np.int64)[text], (at[begin] - w.first[text]).astype(np.int32), size, least, mark, edge))
            total += len(at)
            if total >= GATHER_EDGES:
                yield settle(gathered)
                total = 0
        if total:
            yield settle(gathered)

    return run


def _repeated(key: tuple, rows: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """Of one bucket: the spans of repeated edges."""
    kinds = dict(zip(_BINARY, (np.int64, np.int32, np.int32, np.uint64, np.int8, np.uint32, np.uint16), strict=True))
    parts: dict[str, list] = {n: [] for n in _BINARY}
    for batch in rows:
        for n in _BINARY:
            parts[n] += [np.frombuffer(x, kinds[n]) for x in batch.column(n).to_pylist()]
    doc, start, size, least, kind, low, high = (np.concatenate(parts.pop(n)) for n in _BINARY)
    copy = kind == COPY
    spans = [(doc[copy], start[copy], size[copy])]
    doc, start, size, least, kind = (x[~copy] for x in (doc, start, size, least, kind))
    if len(doc):
        edge = ((high.astype(np.uint64) << np.uint64(32)) | low) ^ np.repeat(mix(least), size)
        _, which, count = np.unique(edge, return_inverse=True, return_counts=True)
        twice = np.bincount(which, np.repeat(kind == TWICE, size), len(count)) > 0
        hit = ((count > 1) | twice)[which]
        path = np.repeat(np.arange(len(doc)), size)
        place = np.arange(len(hit)) - np.repeat(np.cumsum(size) - size, size)
        at = np.flatnonzero(hit)
        head = np.ones(len(at), bool)
        head[1:] = (at[1:] != at[:-1] + 1) | (path[at[1:]] != path[at[:-1]])
        begin = np.flatnonzero(head)
        first = at[begin]
        spans.append((doc[path[first]], start[path[first]] + place[first], np.diff(np.append(begin, len(at)))))
    doc, start, size = (np.concatenate(x) for x in zip(*spans, strict=True))
    for a in range(0, len(doc), 50_000):
        yield pa.RecordBatch.from_arrays([pa.array(x[a : a + 50_000].astype(t)) for x, t in ((doc, np.int64), (start, np.int32), (size, np.int32))], schema=_SPANS)


def _held_runs(width: int):
    def kernel(cols: dict[str, list]) -> dict[str, list]:
        w = Words(cols["text"])
        at, h = w.grams(width)
        runs = np.unique(np.column_stack([w.doc[at].astype(np.uint64), h]), axis=0)[:, 1] if len(at) else h
        names, n = np.unique(runs, return_counts=True)
        return {"run": names.view(np.int64), "n": n}

    return kernel


def frequent_runs(rows: DataFrame, n_rows: int, width: int) -> np.ndarray:
    """Hashes of runs of ``width`` words that many texts of a bounded sample hold."""
    share = int(min(1.0, SAMPLE_TEXTS / max(1, n_rows)) * 1_000_000)
    sample = rows.where(F.pmod(F.xxhash64("row"), F.lit(1_000_000)) < share)
    counts = per_document(sample, _held_runs(width), "run long, n long").groupBy("run").agg(F.sum("n").alias("n"))
    top = counts.where(F.col("n") >= FREQUENT_TEXTS).orderBy(F.desc("n"), "run").limit(MAX_FREQUENT).collect()
    return np.sort(np.array([r.run for r in top], np.int64).view(np.uint64))


def repeated_spans(docs: DataFrame, k: int = K_WORDS) -> DataFrame:
    """Rows (doc_id, start, size): ``size`` repeated edges in a row from word ``start``. Spans may touch."""
    rows = docs.select(F.col("doc_id").alias("row"), "text").where("doc_id is not null and text is not null")
    size = docs.agg(F.sum(F.length("text")).alias("chars"), F.count("*").alias("n")).first()
    buckets = max(1, min(1 << 22, int((size.chars or 0) // BUCKET_CHARS) + 1))
    spread = max(buckets, int(docs.sparkSession.conf.get("spark.sql.shuffle.partitions")))
    sent = rows.mapInArrow(_sent(buckets, k, frequent_runs(rows, size.n, min(MINIMIZER_WORDS, k))), _PATHS)
    return sent.repartition(spread, "bucket").groupBy("bucket").applyInArrow(_repeated, "doc_id long, start int, size int")


def _packed(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """Texts as compressed bytes, for the exchange that follows; columns after doc_id and text stay."""
    import zstandard

    press = zstandard.ZstdCompressor(level=1)
    for batch in batches:
        z = [None if t is None else press.compress(t.encode("utf-8", "surrogatepass")) for t in batch.column("text").to_pylist()]
        rest = batch.schema.names[2:]
        yield pa.RecordBatch.from_arrays([batch.column("doc_id"), pa.array(z, pa.binary()), *map(batch.column, rest)], names=["doc_id", "z", *rest])


def _cut(text: bytes, spans: list[dict] | None, k: int) -> tuple:
    words = text.split()
    if not spans:
        return len(words), 0, hashlib.sha256(b" ".join(words)).hexdigest(), None, []
    at = np.concatenate([np.arange(s["start"], s["start"] + s["size"]) for s in spans])
    gone = covered(len(words), np.unique(at[at + k <= len(words)]), k)
    kept = b" ".join(x for x, g in zip(words, gone.tolist(), strict=True) if not g)
    turn = np.flatnonzero(np.diff(np.concatenate([[0], gone.view(np.int8), [0]]))).reshape(-1, 2).tolist()
    return len(words), int(gone.sum()), hashlib.sha256(kept).hexdigest(), kept.decode("utf-8", "replace"), [{"start": a, "stop": b} for a, b in turn]


def _cleaned(k: int):
    from pyspark.sql.pandas.types import to_arrow_schema
    from pyspark.sql.types import _parse_datatype_string

    schema = to_arrow_schema(_parse_datatype_string(_RESULT))

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        import zstandard

        open_ = zstandard.ZstdDecompressor()
        for batch in batches:
            rows, held = [], 0
            for i in range(batch.num_rows):
                doc, z, spans = (batch.column(n)[i].as_py() for n in ("doc_id", "z", "spans"))
                text = open_.decompress(z) if z is not None else b""
                rows.append((doc, *_cut(text, spans, k)))
                held += len(text)
                if held > 4_000_000 or i == batch.num_rows - 1:
                    yield pa.RecordBatch.from_arrays([pa.array(list(x), f.type) for x, f in zip(zip(*rows, strict=True), schema, strict=True)], schema=schema)
                    rows, held = [], 0

    return run


def _rewritten(k: int, names: list[str]):
    """Rows (z, spans, others): the columns ``names``, the text being what is left of it."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        import zstandard

        open_ = zstandard.ZstdDecompressor()
        for batch in batches:
            texts, held, begin = [], 0, 0
            for i in range(batch.num_rows):
                z, spans = (batch.column(n)[i].as_py() for n in ("z", "spans"))
                text = None if z is None else open_.decompress(z)
                if spans:
                    text = _cut(text, spans, k)[3]
                texts.append(text.decode("utf-8", "surrogatepass") if isinstance(text, bytes) else text)
                held += len(texts[-1] or "")
                if held > 4_000_000 or i == batch.num_rows - 1:
                    others = batch.column("others").slice(begin, len(texts))
                    cells = dict(zip([f.name for f in others.type], others.flatten(), strict=True)) | {"text": pa.array(texts, pa.string())}
                    yield pa.RecordBatch.from_arrays([cells[n] for n in names], names=names)
                    texts, held, begin = [], 0, i + 1

    return run


def substring_rows(rows: DataFrame, key: str, k: int = K_WORDS) -> DataFrame:
    """``rows`` without ``key``, one for one: other columns as they are, texts without their repeated runs.

    ``key`` is a long that differs in all rows, so a row is compared whatever its doc_id, null and repeated
    ones too. A text without repeated runs stays as it is, byte for byte, and a null one null.
    """
    found = repeated_spans(rows.select(F.col(key).alias("doc_id"), "text"), k).groupBy("doc_id").agg(F.collect_list(F.struct("start", "size")).alias("spans"))
    others = F.struct(*[c for c in rows.columns if c not in (key, "text")]).alias("others")
    texts = rows.select(F.col(key).alias("doc_id"), "text", others)
    packed = texts.mapInArrow(_packed, T.StructType([*texts.schema.fields[:1], T.StructField("z", T.BinaryType()), *texts.schema.fields[2:]]))
    out = rows.drop(key)
    return packed.join(found, "doc_id", "left").select("z", "spans", "others").mapInArrow(_rewritten(k, out.columns), out.schema)


def substring_dedup(docs: DataFrame, k: int = K_WORDS) -> DataFrame:
    """Removes every word inside a repeated run of ``k`` words; rows (doc_id, n_words, n_removed, kept_sha256, kept_text, paths).

    kept_text is null where nothing was removed. paths are the compacted repeated spans [start, stop) in
    words of the source. Null text: no words. Texts shorter than k words lose nothing. Every row is a text of its
    own, whatever its doc_id, null and repeated ones too. Edges are judged on the input. Two edges count as equal
    if their minimizers' 63-bit and their own 48-bit hashes are.
    """
    rows = keyed_rows(docs.select("doc_id", "text"), "substring-rows")
    found = repeated_spans(rows.select(F.col("_row").alias("doc_id"), "text"), k).groupBy("doc_id").agg(F.collect_list(F.struct("start", "size")).alias("spans"))
    packed = rows.select(F.col("_row").alias("doc_id"), "text", F.col("doc_id").alias("name")).mapInArrow(_packed, "doc_id long, z binary, name long")
    return packed.join(found, "doc_id", "left").select(F.col("name").alias("doc_id"), "z", "spans").mapInArrow(_cleaned(k), _RESULT)
