"""Language identification by prediction with partial matching over byte context trees.

For every language a tree of contexts of up to three bytes holds frozen counts. A byte costs
-log2 of c / (n + q) in the longest context that has it, after escapes q / (n + q) from the longer ones
(n symbols, q of them distinct; below order 0 all 256 bytes are alike). A text gets the language under
which its code is shortest. Only what has been seen is stored: a table of each order holds, for every run of
bytes that any language has seen, its cost under all languages, and a table of contexts holds the price of
the escape. So scoring is one look-up a byte, and a few more for runs that no language has seen.
"""

from __future__ import annotations

import numpy as np
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import per_document

#: Trees are learned from about this many documents of each language, chosen by a hash of doc_id (fewer: all), and
#: from about so many characters of all languages together, shared out evenly.
MAX_DOCUMENTS, MAX_CHARS = 1_500, 60_000_000
ORDER = 3
SCHEMA = "doc_id long, held_out boolean, lang_pred string, score double"


def _has_letter(text: str) -> bool:
    return any(map(str.isalpha, text))


def _bytes(texts: list[str]) -> tuple[np.ndarray, np.ndarray]:
    """All texts, lower-cased, each after three newlines; and where each begins."""
    raw = [t.lower().encode("utf-8", "surrogatepass") for t in texts]
    buf = np.frombuffer(b"\n\n\n" + b"\n\n\n".join(raw), np.uint8)
    sizes = np.fromiter((len(r) for r in raw), np.int64, len(raw))
    return buf, ORDER + np.concatenate([[0], np.cumsum(sizes + ORDER)]).astype(np.int64)


def _four_grams(cols: dict[str, list]) -> dict[str, list]:
    out: dict[str, list] = {"lang": [], "gram": [], "n": []}
    langs = np.array(cols["lang"], object)
    for lang in sorted(set(cols["lang"])):
        buf, start = _bytes([t for t, x in zip(cols["text"], langs, strict=True) if x == lang])
        inside = np.zeros(len(buf) + 1, np.int64)
        inside[start[:-1]] += 1
        np.subtract.at(inside, start[1:] - ORDER, 1)
        at = np.flatnonzero(np.cumsum(inside[:-1]) > 0)
        x = buf.astype(np.int64)
        gram, n = np.unique((x[at - 3] << 24) | (x[at - 2] << 16) | (x[at - 1] << 8) | x[at], return_counts=True)
        out["lang"] += [lang] * len(gram)
        out["gram"] += gram.tolist()
        out["n"] += n.tolist()
    return out


class Runs:
    """Finds sorted 32-bit keys: open addressing, probed for all asked keys at once."""

    def __init__(self, keys: np.ndarray):
        bits = max(4, int(2 * len(keys)).bit_length())
        self.shift, self.mask = np.uint64(64 - bits), (1 << bits) - 1
        self.keys, self.place = np.full(1 << bits, -1, np.int64), np.zeros(1 << bits, np.int32)
        todo, slot = np.arange(len(keys)), self._slot(keys)
        while len(todo):
            free = np.flatnonzero(self.keys[slot] < 0)
            _, first = np.unique(slot[free], return_index=True)
            won = free[first]
            self.keys[slot[won]], self.place[slot[won]] = keys[todo[won]], todo[won]
            left = np.ones(len(todo), bool)
            left[won] = False
            todo, slot = todo[left], (slot[left] + 1) & self.mask

    def _slot(self, keys: np.ndarray) -> np.ndarray:
        return ((keys.astype(np.uint64) * np.uint64(0x9E3779B97F4A7C15)) >> self.shift).astype(np.int64)

    def find(self, keys: np.ndarray) -> np.ndarray:
        """Places in the sorted keys, -1 where a key isn't among them."""
        out, todo, slot = np.full(len(keys), -1, np.int64), np.arange(len(keys)), self._slot(keys)
        while len(todo):
            here = self.keys[slot]
            hit = here == keys[todo]
            out[todo[hit]] = self.place[slot[hit]]
            on = ~hit & (here >= 0)
            todo, slot = todo[on], (slot[on] + 1) & self.mask
        return out


class Trees:
    """Costs and escapes of all languages over the runs and contexts that any of them has seen."""

    def __init__(self, rows: list[tuple[str, int, int]]):
        self.langs = sorted({r[0] for r in rows})
        if not self.langs:
            return
        lang = np.searchsorted(np.array(self.langs), np.array([r[0] for r in rows]))
        gram = np.array([r[1] for r in rows], np.int64)
        n = np.array([r[2] for r in rows], np.float64)
        width = len(self.langs)
        self.runs, self.contexts, self.cost, self.escape = [], [], [], []
        lower, below = np.full((256, width), 1 / 256), None  # shares of the runs one byte shorter, and how to find them
        for order in range(ORDER + 1):
            run = gram & ((1 << 8 * (order + 1)) - 1)
            runs, contexts = np.unique(run), np.unique(run >> 8)
            at, context = np.searchsorted(runs, run), np.searchsorted(contexts, runs >> 8)
            seen = np.bincount(at * width + lang, n, len(runs) * width).reshape(len(runs), width)
            total, kinds = np.zeros((2, len(contexts), width))
            np.add.at(total, context, seen)
            np.add.at(kinds, context, seen > 0)
            whole = total + kinds
            escape = np.where(whole > 0, kinds / np.maximum(whole, 1), 1.0)
            shorter = runs & ((1 << 8 * order) - 1)
            backed = lower[runs] if order == 0 else lower[below.find(shorter)]
            share = np.where(seen > 0, seen / np.maximum(whole, 1)[context], backed * escape[context])
            self.runs.append(Runs(runs))
            self.contexts.append(Runs(contexts))
            self.cost.append(-np.log2(share).astype(np.float32))
            self.escape.append(-np.log2(escape).astype(np.float32))
            lower, below = share, self.runs[-1]

    def _costs(self, run: np.ndarray, order: int = ORDER) -> np.ndarray:
        """Costs of the last byte of each run of order + 1 bytes under every language."""
        at = self.runs[order].find(run)
        out = self.cost[order][at]
        new = np.flatnonzero(at < 0)
        if len(new):
            asked, inverse = np.unique(run[new], return_inverse=True)
            below = self._costs(asked & ((1 << 8 * order) - 1), order - 1) if order else np.full((len(asked), len(self.langs)), 8, np.float32)
            context = self.contexts[order].find(asked >> 8)
            out[new] = (below + np.where(context[:, None] < 0, 0, self.escape[order][context]))[inverse]
        return out

    def bits(self, texts: list[str]) -> np.ndarray:
        """Code lengths, texts x languages."""
        buf, start = _bytes(texts)
        x = buf.astype(np.int64)
        sums = np.zeros((len(buf) - ORDER + 1, len(self.langs)))
        np.cumsum(self._costs((x[:-3] << 24) | (x[1:-2] << 16) | (x[2:-1] << 8) | x[3:]), axis=0, dtype=np.float64, out=sums[1:])
        return sums[start[1:] - 2 * ORDER] - sums[start[:-1] - ORDER]

    def __call__(self, cols: dict[str, list]) -> dict[str, list]:
        texts = cols["text"]
        readable = [_has_letter(t) for t in texts]
        if not self.langs:
            return {"doc_id": cols["doc_id"], "held_out": cols["held_out"], "lang_pred": ["und"] * len(texts), "score": [0.0] * len(texts)}
        bits = self.bits(texts)
        best = bits.argmin(axis=1)
        share = 1 / np.exp2(np.clip(bits.min(axis=1)[:, None] - bits, -1000, 0)).sum(axis=1)
        return {
            "doc_id": cols["doc_id"], "held_out": cols["held_out"], "lang_pred": [self.langs[b] if ok else "und" for b, ok in zip(best, readable, strict=True)],
            "score": np.where(readable, share, 0.0),
        }


def held_out() -> F.Column:
    return F.coalesce(F.pmod(F.crc32(F.col("doc_id").cast("string").cast("binary")), F.lit(5)) == 0, F.lit(False))


def fit(docs: DataFrame, max_documents: int = MAX_DOCUMENTS) -> Trees:
    """Trees from documents that aren't held out and have a text, a doc_id and a language."""
    known = docs.select("doc_id", "text", "lang").where(F.col("doc_id").isNotNull() & F.col("lang").isNotNull() & F.col("text").isNotNull() & ~held_out())
    found = known.groupBy("lang").agg(F.count("*").alias("n"), F.sum(F.length("text")).alias("chars")).collect()  # one row per language
    if not found:
        return Trees([])
    each = MAX_CHARS / len(found)
    sizes = {r.lang: min(1.0, max_documents / r.n, each / max(1, r.chars)) for r in found}
    draw = F.pmod(F.xxhash64("doc_id", F.lit("tree")), F.lit(1_000_000_000))
    share = F.create_map(*[F.lit(x) for k, part in sizes.items() for x in (k, int(part * 1_000_000_000))])
    grams = per_document(known.where(draw < share[F.col("lang")]), _four_grams, "lang string, gram long, n long")
    rows = grams.groupBy("lang", "gram").agg(F.sum("n").alias("n"))
    return Trees([(r.lang, r.gram, r.n) for r in rows.collect()])  # distinct runs of four bytes, at most as many as the characters of the sample have bytes


def identify(docs: DataFrame, trees: Trees) -> DataFrame:
    """Rows (doc_id, held_out, lang_pred, score), one per row of ``docs``; score is the code-length posterior of the winner.

    A letter is what Unicode classes as one (``str.isalpha``). Null texts and texts without a letter get ``und`` and 0. Ties go to the language first in the alphabet.
    With nothing to learn from, all get ``und``. Only the text is read for a prediction.
    """
    broadcast = docs.sparkSession.sparkContext.broadcast(trees)  # bounded by the sample that the trees were learned from
    return per_document(docs.select("doc_id", "text", held_out().alias("held_out")), lambda cols: broadcast.value(cols), SCHEMA)
