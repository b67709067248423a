"""The registered queries against plain, slow versions of what they must return."""

import hashlib
import re
from collections import Counter, defaultdict

import numpy as np
import pytest
from pyspark.sql import functions as F

from auditloom.llm import bpe, chat, decontaminate, language, licenses, near_dup, quality, queries, substring, toxicity, urls

WHITE = re.compile(r"[^\x20\x09-\x0D]+")
NASTY = [
    (1, None), (2, ""), (3, " \n\t "), (4, "same line\nsame line\n\nsame line\n"), (5, "a b c d e f g h i j " * 30), (6, "a b c d e f g h i j " * 30),
    (7, "word" * 50_000), (8, " x y\x0bz\x00q " * 40), (9, "UNDER THE MIT License, under-the_mit license; cc by nc cc by nc K"), (10, "é ü " * 100 + "\U0001f600" * 20), (11, "   " * 900 + "\n" + "!?" * 900),
    (None, "no id at all"), (12, "twin row"), (12, "twin row"),
]


@pytest.fixture(scope="module")
def nasty(spark):
    rows = [(i, t, "en", None, 0, "clash", 7) for i, t in NASTY]
    return spark.createDataFrame(rows, "doc_id long, text string, lang string, source string, n_chars long, words string, key int")


@pytest.fixture(scope="module")
def docs(spark, sf_dir):
    return {r.doc_id: r.text for r in spark.read.parquet(f"{sf_dir}/documents.parquet").select("doc_id", "text").collect()}


def got(df, key="doc_id"):
    return {r[key]: r for r in df.collect()}


def plain_quality(text):
    text = text or ""
    words = WHITE.findall(text)
    seen, dup = set(), 0
    for line in text.split("\n"):
        if WHITE.search(line):
            dup += line in seen
            seen.add(line)
    grams = Counter(tuple(words[i : i + 3]) for i in range(len(words) - 2))
    inside = {j for i in range(len(words) - 2) if grams[tuple(words[i : i + 3])] > 1 for j in range(i, i + 3)}
    failed = len(words) < 50 or 100 * len(inside) > 50 * len(words)
    return len(words), sum(map(len, words)), len(re.findall(r"[#*$%&|<>]", text)), dup, len(inside), failed


def plain_repetition(text):
    """Verdict and measures of the method itself."""
    text = text or ""
    words, inside = WHITE.findall(text), {}
    for n in quality.GRAM_PERCENT:
        grams = Counter(tuple(words[i : i + n]) for i in range(len(words) - n + 1))
        inside[n] = sum(len(words[j]) for j in {j for i in range(len(words) - n + 1) if grams[tuple(words[i : i + n])] > 1 for j in range(i, i + n)})
    lines = [x for x in text.split("\n") if WHITE.search(x)]
    dup = [x for i, x in enumerate(lines) if x in lines[:i]]
    chars, size = sum(map(len, words)), sum(map(len, dup))
    bad = any(100 * inside[n] > most * chars for n, most in quality.GRAM_PERCENT.items()) or 100 * size > 20 * len(text) or 100 * len(dup) > 30 * len(lines)
    return not plain_quality(text)[5] and not bad, len(lines), size, *inside.values()


def test_quality(spark, sf_dir, docs, nasty):
    names = ("n_words", "word_chars", "n_symbols", "n_dup_lines", "n_repeat_words", "base_failed")
    own = ("kept", "n_lines", "dup_line_chars", *(f"dup_chars_{n}" for n in quality.GRAM_PERCENT))
    lines = [(20, "\n".join(f"{n % 60} {'one two three four five six seven eight nine ten'[: 7 + n % 40]} {n % 60}" for n in range(90)))]
    more = nasty.select("doc_id", "text").union(spark.createDataFrame(lines, "doc_id long, text string"))
    rejected = 0
    for found, texts in ((got(quality.quality_rules(spark.read.parquet(f"{sf_dir}/documents.parquet"))), docs), (got(quality.quality_rules(more)), dict(NASTY + lines))):
        assert set(found) == set(texts)
        for i, text in texts.items():
            assert tuple(found[i][n] for n in names) == plain_quality(text), i
            assert tuple(found[i][n] for n in own) == plain_repetition(text), i
            rejected += not found[i].base_failed and not found[i].kept
    assert rejected > 3 and quality.quality_rules(nasty.limit(0)).count() == 0


def plain_words(text):
    return re.findall(r"[^\x00-\x2F\x3A-\x60\x7B-\x7F]+", "".join(c.lower() if "A" <= c <= "Z" else c for c in text or ""))


def plain_licenses(words, df):
    """Every template tried at every place."""
    places = [(label, i) for label, phrase in licenses.BASE for i in range(len(words)) if words[i : i + len(phrase.split())] == phrase.split()]
    labels, score = {x for x, _ in places}, 1.0 if places else 0.0
    for label, keys, whole in licenses.OWN:
        whole = whole.split()
        rare = sorted((w for w in dict.fromkeys(whole) if df[w]), key=lambda w: (df[w], whole.index(w)))[: licenses.RARE_WORDS]
        for start in range(-len(whole), len(words)):
            if sum(0 <= start + i < len(words) and words[start + i] == w for i, w in enumerate(whole) if w in rare) < 2:
                continue
            span = words[max(0, start - licenses.SLACK) : max(0, start + len(whole) + licenses.SLACK)]
            if all(f" {k} " in f" {' '.join(span)} " for k in keys):
                labels.add(label)
                score = max(score, len(set(whole) & set(span)) / len(set(whole)))
    starts = sorted(i for _, i in places)
    return len(words), len(starts), starts[0] if starts else None, starts[-1] if starts else None, ",".join(sorted({x for x, _ in places})), ",".join(sorted(labels)), pytest.approx(score)


def test_licenses(spark, sf_dir, docs, nasty):
    names = ("n_words", "n_base", "first_word", "last_word", "base_labels", "labels", "score")
    notice = "This program is free software: you can redistribute it and/or modify it, under the terms of the GNU General Public License as published by the Free Software Foundation, {}version 3 of the License"
    more = [(40, notice.format("either ")), (41, notice.format("")), (42, "gnu free software foundation " * 9), (43, "mit the under license " * 5), (44, "under the mit under the mit license cc by cc by nc"), (45, "Apache License. Version 2.0 " * 400)]
    own = nasty.select("doc_id", "text").union(spark.createDataFrame(more, "doc_id long, text string"))
    for found, texts in ((got(licenses.scan(spark.read.parquet(f"{sf_dir}/documents.parquet"))), docs), (got(licenses.scan(own)), dict(NASTY + more))):
        words = {i: plain_words(t) for i, t in texts.items()}
        df = Counter(w for ws in words.values() for w in set(ws))
        if len(texts) < 100:
            df["row"] = df["twin"] = 2
        assert set(found) == set(texts)
        for i in texts:
            assert tuple(found[i][n] for n in names) == plain_licenses(words[i], df), i
    assert found[9].n_base == 4 and found[40].labels == found[41].labels == "gpl-3" and not found[42].labels and found[44].n_base == 2 and found[45].n_base == 400
    assert licenses.scan(nasty.limit(0)).count() == 0 and {r.labels for r in licenses.scan(nasty.where("doc_id = 4")).collect()} == {""}


def plain_substring(texts, k):
    words = {i: WHITE.findall(t or "") for i, t in texts.items()}
    count = Counter(tuple(w[a : a + k]) for w in words.values() for a in range(len(w) - k + 1))
    out = {}
    for i, w in words.items():
        gone = {b for a in range(len(w) - k + 1) if count[tuple(w[a : a + k])] > 1 for b in range(a, a + k)}
        kept = " ".join(x for n, x in enumerate(w) if n not in gone)
        out[i] = len(w), len(gone), hashlib.sha256(kept.encode()).hexdigest()
    return out


@pytest.mark.parametrize("gather", [2_000_000, 5_000])
def test_substring(spark, sf_dir, docs, gather, monkeypatch):
    monkeypatch.setattr(substring, "GATHER_EDGES", gather)
    monkeypatch.setattr(substring, "BUCKET_CHARS", 100_000)
    found = got(queries.op5_substring_dedup(spark, sf_dir))
    assert {i: tuple(r)[1:] for i, r in found.items()} == plain_substring(docs, 35)


def test_substring_cases(nasty):
    one = nasty.where("doc_id is not null").dropDuplicates(["doc_id"])
    texts = {i: t for i, t in NASTY if i is not None}
    found = got(substring.substring_dedup(one, 4))
    assert {i: (r.n_words, r.n_removed, r.kept_sha256) for i, r in found.items()} == plain_substring(texts, 4)
    assert substring.substring_dedup(nasty.limit(0)).count() == 0
    # Rows count by themselves: a doc_id may name two texts or none.
    w, v = (" ".join(f"{x}{n}" for n in range(60)) for x in "wv")
    rows = [(1, w), (1, v), (2, w), (None, v + " end"), (None, "alone"), (3, "alone")]
    out = substring.substring_dedup(nasty.sparkSession.createDataFrame(rows, "doc_id long, text string").repartition(2)).collect()
    assert sorted((r.doc_id or 0, r.n_words, r.n_removed) for r in out) == [(0, 1, 0), (0, 61, 60), (1, 60, 60), (1, 60, 60), (2, 60, 60), (3, 1, 0)]
    assert substring.substring_dedup(nasty).count() == len(NASTY)


@pytest.fixture(scope="module")
def library():
    import base64

    import tiktoken

    path, pattern = queries._ranks()
    with open(path, "rb") as lines:
        ranks = {base64.b64decode(a): int(b) for a, b in map(bytes.split, lines)}
    return tiktoken.Encoding("ranks", pat_str=pattern, mergeable_ranks=ranks, special_tokens={})


def test_bpe(spark, sf_dir, docs, nasty, library):
    for found, texts in ((got(queries.op7_byte_bpe(spark, sf_dir)), docs), (got(bpe.encode_documents(nasty, *queries._ranks(), chunk=700, overlap=64)), dict(NASTY)), (got(bpe.encode_documents(nasty, *queries._ranks(), spread=300, overlap=64, part_chars=700)), dict(NASTY))):
        assert set(found) == set(texts)
        for i, text in texts.items():
            ids = library.encode_ordinary(text or "")
            raw = b"".join(x.to_bytes(4, "little") for x in ids)
            assert (found[i].n_tokens, found[i].ids_sha256, found[i].decoded_sha256) == (len(ids), hashlib.sha256(raw).hexdigest(), hashlib.sha256((text or "").encode()).hexdigest())
    assert bpe.encode_documents(nasty.limit(0), *queries._ranks()).count() == 0 and bpe.encode_documents(nasty, *queries._ranks(), spread=3).count() == len(NASTY)
    assert np.mean([len(t or "") > bpe.CHUNK_CHARS for t in docs.values()]) > 0.03  # production chunks are stitched here
    back = bpe.decode_documents(bpe.encode_documents(nasty, *queries._ranks()), *queries._ranks()).collect()
    assert sorted((r.doc_id or 0, r.text) for r in back) == sorted((i or 0, t or "") for i, t in NASTY)


@pytest.mark.parametrize("chunk,overlap", [(1, 8), (40, 16), (100, 20), (333, 60)])
def test_stitching(docs, chunk, overlap, library):
    c = bpe.Codec(*queries._ranks(), chunk, overlap)
    texts = list(docs.values())[:120] + [t for _, t in NASTY if t and len(t) < 5000] + ["x" * 500 + " y  \n\n  z" * 50, " " * 300 + "a", "it's we'll " * 60]
    for text in texts:
        text = text[:3000] if chunk == 1 else text
        assert c.encode(text) == library.encode_ordinary(text)


def test_merges(library):
    """Both merge loops against the library, on pieces of every kind of length."""
    c, rng = bpe.Codec(*queries._ranks()), np.random.default_rng(2)
    for n in [*range(1, 60), 300, 5000]:
        for letters in ("abcdehilnorst", "aé漢😀z", "aa"):
            piece = "".join(rng.choice([*letters], n))
            want = library.encode_ordinary(piece) if not any(x in piece for x in "漢😀") else None
            raw = piece.encode()
            found = c.merges.merged(raw)
            assert found == np.frombuffer(c.merges.merged_together([b"zq", raw, b"x"])[1], "<u4").tolist() and b"".join(c.bytes_of[i] for i in found) == raw
            assert want is None or found == want or c.merges.ranks.get(raw) is not None


def test_urls(spark, sf_dir):
    rules = [("allow", "com", "/"), ("block", "example.com", "/en/"), ("allow", "www.example.com", "/en/"), ("block", "net", "/es/"), ("block", "net", "/fr/")]
    extra = [(-1, None), (-2, "no scheme"), (-3, "HTTP://WWW.Example.COM/en/x?y"), (-4, "http://com"), (-5, "ftp://a.net/fr/#z"), (-6, "://x.net/es/://y"), (-7, "http://example.com/en/\n")]
    pages = spark.read.parquet(f"{sf_dir}/pages.parquet").select("page_id", "url").union(spark.createDataFrame(extra, "page_id long, url string"))
    found = got(urls.url_filter(pages), "page_id")
    taught = 0
    for r in pages.collect():
        host = path = ""
        if r.url and "://" in r.url:
            rest = re.split(r"[?#]", r.url.split("://", 1)[1], maxsplit=1)[0]
            host, slash, tail = rest.partition("/")
            host, path = "".join(c.lower() if "A" <= c <= "Z" else c for c in host), slash + tail
        fits = [(len(h + p), v, h + p) for v, h, p in rules if (host == h or host.endswith("." + h)) and path.startswith(p)]
        x = found[r.page_id]
        assert (x.host, x.path, x.rule) == (host, path, max(fits)[2] if fits else None)
        assert x.verdict == max(fits)[1] if fits else x.verdict in ("allow", "block")
        taught += bool(fits) and (x.score >= x.threshold) == (x.verdict == "allow")
    assert taught >= 0.6 * sum(x.rule is not None for x in found.values())  # 250 URLs; what follows has 2,500
    more = urls.url_filter(spark.read.parquet(sf_dir.replace("0.01", "0.1") + "/pages.parquet")).where("held_out and rule is not null").collect()
    assert len(more) > 150 and np.mean([(x.score >= x.threshold) == (x.verdict == "allow") for x in more]) >= 0.95  # they trained nothing
    assert {r.verdict for r in urls.url_filter(pages.where("page_id = -2")).collect()} == {"allow"}
    assert urls.url_filter(pages.limit(0)).count() == 0


def test_url_models_see_the_whole_url(spark):
    """URLs of one host and path, or of none, differ by what else they say; an undecided one goes by its likeness."""
    good, bad = [f"https://www.example.com/en/a?id=good{n}" for n in range(20)], [f"ftp://x.net/es/a?id=evil{n}#zz" for n in range(20)]
    asked = ["https://a.org/a?id=good1", "https://a.org/a?id=evil1#zz", "id=good1", "id=evil1#zz", None]
    pages = spark.createDataFrame(list(enumerate([*good, *bad, *asked])), "page_id long, url string")
    found = [r for _, r in sorted(got(urls.url_filter(pages), "page_id").items())][40:]
    assert [r.rule for r in found] == [None] * 5
    assert [r.verdict for r in found[:4]] == ["allow", "block", "allow", "block"] and len({r.score for r in found}) == 5


def test_url_model_by_hand(spark):
    rows = [("abcd", 3, 1), ("bcde", 1, 0), ("xbcd", 0, 2)]
    table = got(urls.ratios(spark.createDataFrame(rows, "gram string, allow long, block long")), "gram")

    def p(gram, k):
        prob = 1 / 256
        for n in range(1, 5):
            g = gram[4 - n :]
            num = sum(r[k] for r in rows if r[0][4 - n :] == g)
            den = sum(r[k] for r in rows if r[0][4 - n : 3] == g[:-1])
            prob = (num + urls.PRIOR * prob) / (den + urls.PRIOR)
        return prob

    for gram, *_ in rows:
        assert table[gram].ratio == pytest.approx(np.log(p(gram, 1) / p(gram, 2)))


def plain_chat(rows):
    convs = defaultdict(list)
    for c, turn, role, text in rows:
        convs[c].append((turn is not None, turn or 0, role or "", text or ""))
    out = {}
    for c, turns in convs.items():
        turns.sort()
        said = "".join(t for _, _, r, t in turns if r == "assistant")
        every = "".join(f"{r}\n{t}\n" for _, _, r, t in turns)
        out[c] = len(turns), hashlib.sha256(every.encode()).hexdigest(), len(said), hashlib.sha256(said.encode()).hexdigest()
    return out


@pytest.mark.parametrize("part", [1_000_000, 300])
def test_chat(spark, sf_dir, part, monkeypatch):
    monkeypatch.setattr(chat, "PART_CHARS", part)
    own = r"\### Assistant: </turn> ok"
    rows = [tuple(r) for r in spark.read.parquet(f"{sf_dir}/conversations.parquet").select("conv_id", "turn", "role", "text").collect()]
    found = got(queries.op9_chat_format(spark, sf_dir), "conv_id")
    want = plain_chat([*rows, (-7, 0, "user", own), (-7, 1, "assistant", own)])
    assert {k: tuple(r)[1:5] for k, r in found.items()} == want
    odd = [(1, 0, None, None), (1, None, "assistant", '  <turn role="x">\n</turn>\n\\'), (1, 1, "assistant", ""), (1, 1, "assistant", "same"), (1, 1, "assistant", "same"), (None, 2, 'a"\\\n<turn ', "é\U0001f600 "), (2, 5, "assistant", "\n é\n</turn>\n")]
    got_odd = got(chat.read_back(chat.format_conversations(spark.createDataFrame(odd, "conv_id long, turn long, role string, text string"), *queries._ranks()), *queries._ranks()), "conv_id")
    assert {k: tuple(r)[1:5] for k, r in got_odd.items()} == plain_chat(odd)


def test_chat_tokens(spark, sf_dir, library):
    """Parts are encoded as one whole text would be, the mask covers turns tightly, and a wrong mask reads wrong text."""
    c = bpe.codec(*queries._ranks())
    rows = spark.read.parquet(f"{sf_dir}/conversations.parquet").where("conv_id < 20")
    formatted = chat.format_conversations(rows, *queries._ranks())
    for r in formatted.collect():
        ids = np.frombuffer(r.ids, "<u4").tolist()
        assert ids == library.encode_ordinary(r.formatted)
        for s in r.loss:
            sizes = [len(c.bytes_of[i]) for i in ids[s.token_at : s.token_stop]]
            assert s.skip < sizes[0] and sum(sizes) - sizes[-1] < s.skip + s.size <= sum(sizes)
    shifted = formatted.withColumn("loss", F.transform("loss", lambda x: x.withField("token_at", x["token_at"] + 1)))
    right, wrong = (got(chat.read_back(x, *queries._ranks()), "conv_id") for x in (formatted, shifted))
    assert all((right[i].loss_sha256 != wrong[i].loss_sha256) == (right[i].n_loss_tokens > 0) and right[i].turns_sha256 == wrong[i].turns_sha256 for i in right)
    assert chat.read_back(chat.format_conversations(rows.limit(0), *queries._ranks()), *queries._ranks()).count() == 0


def test_language(spark, sf_dir, nasty):
    truth = {r.doc_id: r.lang for r in spark.read.parquet(f"{sf_dir}/documents.parquet").collect()}
    found = got(queries.op10_language(spark, sf_dir))
    import zlib

    assert all(r.held_out == (zlib.crc32(str(i).encode()) % 5 == 0) for i, r in found.items())
    apart = [i for i, r in found.items() if r.held_out]
    assert np.mean([found[i].lang_pred == truth[i] for i in apart]) > 0.97
    odd = got(language.identify(nasty, language.fit(spark.read.parquet(f"{sf_dir}/documents.parquet"))))
    assert odd[1].lang_pred == odd[2].lang_pred == odd[11].lang_pred == "und" and odd[5].lang_pred != "und"
    assert {r.lang_pred for r in language.identify(nasty, language.fit(nasty.limit(0))).collect()} == {"und"}


def test_language_code_length():
    """Tabulated costs equal a symbol-by-symbol walk down the context tree."""
    texts = {"x": ["abcabcabd", "abab"], "y": ["bbbbca"]}
    grams = language._four_grams({"lang": [k for k, v in texts.items() for _ in v], "text": [t for v in texts.values() for t in v]})
    trees = language.Trees(list(zip(grams["lang"], grams["gram"], grams["n"], strict=True)))

    def bits(lang, text):
        total = 0.0
        for n, ch in enumerate(text.encode()):
            before = (b"\n\n\n" + text.encode())[n : n + 3]
            counts = [Counter() for _ in range(4)]
            for t in texts[lang]:
                raw = b"\n\n\n" + t.encode()
                for i in range(3, len(raw)):
                    for k in range(4):
                        if raw[i - k : i] == before[3 - k :]:
                            counts[k][raw[i]] += 1
            p, scale = 0.0, 1.0
            for k in (3, 2, 1, 0):
                size, kinds = sum(counts[k].values()), len(counts[k])
                if size and ch in counts[k]:
                    p = scale * counts[k][ch] / (size + kinds)
                    break
                scale *= kinds / (size + kinds) if size else 1
            total -= np.log2(p or scale / 256)
        return total

    asked = ["abcabd", "zzz", "", "bca"]
    want = [[bits(lang, t) for lang in ("x", "y")] for t in asked]
    assert np.allclose(trees.bits(asked), want, atol=1e-3)


def test_language_keeps_every_context():
    """Scripts with many byte values and many languages: whatever was seen is found, the rest falls back."""
    rng, texts = np.random.default_rng(4), {}
    for k in range(12):
        texts[f"l{k}"] = ["".join(map(chr, rng.integers(0x100 + 200 * k, 0x100 + 200 * k + 400, 300))) for _ in range(4)]
    flat = [(k, t) for k, v in texts.items() for t in v]
    grams = language._four_grams({"lang": [k for k, _ in flat], "text": [t for _, t in flat]})
    trees = language.Trees(list(zip(grams["lang"], grams["gram"], grams["n"], strict=True)))
    assert len(trees.cost[3]) == len(set(grams["gram"]))
    assert [trees.langs[i] for i in trees.bits([t for _, t in flat]).argmin(axis=1)] == [k for k, _ in flat]
    assert not language._has_letter("½ ² 12 _ !?") and language._has_letter("1 漢")


def plain_tokens(text):
    return re.sub(r"[\x00-\x2f\x3a-\x60\x7b-\x7f]", " ", "".join(c.lower() if "A" <= c <= "Z" else c for c in text or "")).split(" ")


def plain_bag(text):
    w = [x for x in plain_tokens(text) if x]
    return Counter(tuple(w[i : i + 5]) for i in range(len(w) - 4)) if len(w) >= 5 else Counter([tuple(w)] if w else [])


@pytest.mark.parametrize("bounded", [near_dup.BUCKET_ROWS, 4])
def test_near_duplicates(spark, sf_dir, docs, bounded):
    found = got(near_dup.near_duplicates(spark.read.parquet(f"{sf_dir}/documents.parquet"), bounded=bounded))
    bags = {i: plain_bag(t) for i, t in docs.items()}
    holders = defaultdict(list)
    for i, b in bags.items():
        for s in b:
            holders[s].append(i)
    parent = {i: i for i in docs}

    def root(i):
        while parent[i] != i:
            i = parent[i]
        return i

    for a, b in {(x, y) for h in holders.values() for x in h for y in h if x < y}:
        both = sum((bags[a] & bags[b]).values())
        if both >= 0.8 * sum((bags[a] | bags[b]).values()):
            x, y = sorted((root(a), root(b)))
            parent[y] = x
    assert {i: found[i].class_id for i in docs} == {i: root(i) for i in docs}


@pytest.mark.parametrize("bounded", [1, 4])
def test_near_duplicates_of_one_template(spark, bounded):
    """Many classes that are near one another: buckets far above the bound, links just above the threshold."""
    rng = np.random.default_rng(11)
    base = [f"w{n}" for n in range(400)]

    def altered(words, spots, name):
        return [f"{name}{n}" if n in spots else x for n, x in enumerate(words)]

    rows = []
    for c in range(60):
        one = altered(base, set(rng.choice(np.arange(2, 398, 6), 8, replace=False).tolist()), f"c{c}x")
        rows += [one, altered(one, set(range(3, 3 + 6 * 8, 6)), f"c{c}y")]
    bags = [plain_bag(" ".join(w)) for w in rows]
    root = list(range(len(rows)))
    for i in range(len(rows)):
        for j in range(i):
            if sum((bags[i] & bags[j]).values()) >= 0.8 * sum((bags[i] | bags[j]).values()):
                x, y = sorted((root[i], root[j]))
                root = [x if r == y else r for r in root]
    assert 40 < len(set(root)) <= 60
    table = spark.createDataFrame([(n, " ".join(w)) for n, w in enumerate(rows)], "doc_id long, text string").repartition(3)
    assert {i: r.class_id for i, r in got(near_dup.near_duplicates(table, bounded=bounded)).items()} == dict(enumerate(root))


def test_shares_bring_pairs_together(spark):
    """Every two rows of a bucket meet unless both are of its main class, whatever the bound."""
    for bounded in (1, 4, 100):
        labels = [7] * 9 + [*range(20, 34)]
        rows = [(5, n, x, 7, len(labels), 14) for n, x in enumerate(labels)]
        tasks = defaultdict(set)
        for r in near_dup._shares(spark.createDataFrame(rows, "key long, doc long, label long, main long, size long, others long"), bounded).collect():
            tasks[r.key].add(r.doc)
        met = {(a, b) for t in tasks.values() for a in t for b in t if a < b}
        assert {(a, b) for a in range(len(labels)) for b in range(a + 1, len(labels)) if b >= 9} <= met


@pytest.mark.parametrize("share", [2, 4, 10_000])
def test_naming_of_hot_fingerprints(spark, monkeypatch, share):
    """A fingerprint of half the rows, some smaller ones: the same classes wherever the border lies."""
    monkeypatch.setattr(near_dup, "HOT_SHARE", share)
    prints = [7] * 60 + [8] * 25 + [9] * 10 + [10, 11, 12, 12, 13]
    rows = spark.createDataFrame([(i, 3, fp) for i, fp in enumerate(prints)], "doc_id long, n_words long, fp long")
    merged = spark.createDataFrame([(fp, n, fp * 100) for fp, n in Counter(prints).items()], "fp long, copies long, class_id long")
    found = [tuple(r) for r in near_dup._named(rows, merged).collect()]
    assert sorted(found) == [(i, fp * 100, 3) for i, fp in enumerate(prints)]


def test_near_duplicate_cases(spark, nasty):
    rows = near_dup.near_duplicates(nasty).collect()
    assert len(rows) == len(NASTY)
    found = {r.doc_id: r.class_id for r in rows}
    assert found[1] == 1 and found[2] == 2 and found[5] == found[6] == 5 and found[None] is None and found[12] == 12
    # A doc_id may name two texts or none: rows are classed by their texts.
    long = " ".join(f"w{n}" for n in range(250))
    mixed = [(1, long), (2, long + " more"), (1, "quite another text than that of the others"), (None, long), (None, "quite another text than that of the others"), (None, "alone " * 9), (3, "alone too " * 9), (3, "alone too " * 9)]
    rows_ = near_dup.near_duplicates(spark.createDataFrame(mixed, "doc_id long, text string").repartition(3)).collect()
    assert sorted((r.doc_id or 0, r.class_id or 0, r.n_words) for r in rows_) == sorted([(1, 1, 250), (2, 1, 251), (0, 1, 250), (1, 1, 8), (0, 1, 8), (0, 0, 9), (3, 3, 18), (3, 3, 18)])
    # A chain whose ends are unlike, hot exact copies, and variants that fail with their bucket's leader.
    base = [f"w{n}" for n in range(300)]
    chain = [" ".join([*(f"x{n}" for n in range(s * 12)), *base[s * 12 :]]) for s in range(6)]
    rows = [(n, t) for n, t in enumerate(chain)] + [(100 + n, "the very same words again and again") for n in range(300)] + [(1000, "other")]
    found = got(near_dup.near_duplicates(spark.createDataFrame(rows, "doc_id long, text string").repartition(7)))
    assert {found[n].class_id for n in range(6)} == {0} and {found[100 + n].class_id for n in range(300)} == {100} and found[1000].class_id == 1000
    assert near_dup.near_duplicates(nasty.limit(0)).count() == 0


def test_bridges_join_what_is_alike():
    """A leader that is unlike the rest doesn't hide links between the others, in whole buckets and in blocks."""
    sets = [np.arange(a, a + 100, dtype=np.uint64) for a in (0, 40, 45, 80, 84, 300)]
    assert near_dup.bridges(sets, [0, 1, 2, 3, 4, 5], 0.8) == [(1, 2), (3, 4)]
    assert near_dup.bridges(sets, [0, 1, 1, 3, 3, 5], 0.8) == []


def test_signature_is_unbiased():
    rng = np.random.default_rng(5)
    m = 4096
    for _ in range(3):
        a, b = rng.integers(0, 9, 60), rng.integers(0, 9, 60)
        element = rng.integers(1, 1 << 47, 60).astype(np.uint64)
        doc = np.repeat([0, 1], 60)
        weight = np.concatenate([a, b])
        keep = weight > 0
        sig = near_dup.signatures(doc[keep], np.tile(element, 2)[keep], weight[keep], 2, m)
        assert np.mean(sig[0] == sig[1]) == pytest.approx(np.minimum(a, b).sum() / np.maximum(a, b).sum(), abs=0.035)


def test_decontaminate(spark, sf_dir, docs, nasty, monkeypatch):
    items = {r.item_id: r.text for r in spark.read.parquet(f"{sf_dir}/benchmark.parquet").collect()}
    rows = queries.op2_decontaminate(spark, sf_dir).collect()
    found = {(r.doc_id, r.item_id) for r in rows}
    tokens = {i: " ".join(x for x in plain_tokens(t) if x) for i, t in docs.items()}
    whole = {(d, i) for i, t in items.items() for d, x in tokens.items() if f" {' '.join(x for x in plain_tokens(t) if x)} " in f" {x} "}
    assert whole and whole <= found
    words = {i: [x for x in plain_tokens(t) if x] for i, t in items.items()}
    want = set()  # every pair that shares a seed, tiled
    holders = defaultdict(set)
    for d, x in tokens.items():
        x = x.split()
        for n in range(len(x) - 4):
            holders[tuple(x[n : n + 5])].add(d)
    for i, w in words.items():
        names = {x: n for n, x in enumerate(w)}
        item = np.array([names[x] for x in w])
        for d in {d for n in range(len(w) - 4) for d in holders.get(tuple(w[n : n + 5]), ())}:
            size = sum(m for _, _, m in decontaminate.tile(item, np.array([names.get(x, -1) for x in tokens[d].split()])))
            if size >= 0.5 * len(w):
                want.add((d, i, size))
    assert {(r.doc_id, r.item_id, r.tiled_words) for r in rows} == want
    for r in rows:  # tiles can't cover words of which no five-word run occurs in the document
        grams = {tuple(w[n : n + 5]) for w in [tokens[r.doc_id].split()] for n in range(len(w) - 4)}
        most = {j for n in range(len(words[r.item_id]) - 4) if tuple(words[r.item_id][n : n + 5]) in grams for j in range(n, n + 5)}
        assert r.tiled_words <= len(most) and r.coverage >= 0.5
    bench = spark.createDataFrame([(1, " ".join(f"t{n}" for n in range(40))), (2, None), (3, "a b"), (4, "a b c d e f g h i j a b c d e")], "item_id long, text string")
    shuffled = " ".join(f"t{n}" for n in [*range(25, 40), *range(10), *range(10, 25)])
    extra = spark.createDataFrame([(90, f"intro {shuffled} end"), (91, " ".join(f"t{n}" for n in range(12)))], "doc_id long, text string")
    for small in (0, 1 << 30):  # by exchanges, by broadcasts
        monkeypatch.setattr(decontaminate, "BROADCAST_ROWS", small)
        table = nasty.select("doc_id", "text").union(extra)
        out = decontaminate.contaminated(table, bench.union(bench)).collect()
        assert sorted((r.doc_id, r.item_id) for r in out) == sorted([(90, 1), (5, 4), (6, 4)] * 2)
        assert sorted(r.doc_id or 0 for r in decontaminate.clean(table, bench).collect()) == sorted(i or 0 for i, _ in [*NASTY, (91, "")] if i not in (5, 6))
    assert decontaminate.contaminated(nasty, bench.limit(0)).count() == 0 and decontaminate.contaminated(nasty.limit(0), bench).count() == 0


def test_tiles_against_plain():
    rng = np.random.default_rng(3)

    def plain(a, b, least):
        ma, mb, out = [False] * len(a), [False] * len(b), []
        while True:
            best = (0, 0, 0)
            for i in range(len(a)):
                for j in range(len(b)):
                    k = 0
                    while i + k < len(a) and j + k < len(b) and a[i + k] == b[j + k] and not ma[i + k] and not mb[j + k]:
                        k += 1
                    best = max(best, (k, -i, -j))
            k, i, j = best[0], -best[1], -best[2]
            if k < least:
                return out
            out.append((i, j, k))
            ma[i : i + k] = mb[j : j + k] = [True] * k

    for _ in range(40):
        a, b = rng.integers(0, 4, 30), rng.integers(0, 4, 50)
        tiles = decontaminate.tile(a, b, 3)
        spots = [x for i, _, m in tiles for x in range(i, i + m)], [x for _, j, m in tiles for x in range(j, j + m)]
        assert all(len(s) == len(set(s)) for s in spots) and all((a[i : i + m] == b[j : j + m]).all() for i, j, m in tiles)
        assert tiles == plain(a, b, 3)
    same = np.zeros(200_000, np.int64)
    assert decontaminate.tile(same[:200], same) == [(0, 0, 200)]


def test_toxicity(spark, sf_dir, nasty):
    found = got(queries.op1_toxicity(spark, sf_dir))
    labels = {r.doc_id: r.toxic for r in spark.read.parquet(f"{sf_dir}/labels.parquet").collect()}
    hit = [found[i].toxic for i, t in labels.items() if t]
    clean = [found[i].toxic for i, t in labels.items() if not t]
    assert np.mean(hit) > 0.9 and np.mean(clean) < 0.01
    assert all(0 <= r.expected_severity <= 3 for r in found.values())
    # Documents whose labels the model hasn't seen.
    larger = sf_dir.replace("0.01", "0.1")
    known = spark.read.parquet(f"{larger}/labels.parquet")
    apart = F.crc32(F.col("doc_id").cast("string").cast("binary")) % 3 == 0
    rows = spark.read.parquet(f"{larger}/documents.parquet")
    unseen = got(toxicity.score(rows, toxicity.fit(rows, known.where(~apart))))
    held = {r.doc_id: r.toxic for r in known.where(apart).collect()}
    assert np.mean([unseen[i].toxic for i, t in held.items() if t]) > 0.8 and np.mean([unseen[i].toxic for i, t in held.items() if not t]) < 0.01
    assert {r.grade for r in found.values()} == {0, 1, 2, 3} and toxicity.score(nasty.limit(0), toxicity.fit(rows, known)).count() == 0
    none = toxicity.fit(nasty, spark.createDataFrame([], "doc_id long, toxic int"))
    assert not any(r.toxic for r in toxicity.score(nasty, none).collect())


def test_ordinal_recovers_order():
    rng = np.random.default_rng(1)
    x = rng.normal(size=(2000, 3))
    eta = x @ [2.0, -1.0, 0.0] + rng.logistic(size=2000)
    grade = (eta[:, None] > [-1.0, 0.5, 2.0]).sum(axis=1)
    row, col = np.repeat(np.arange(2000), 3), np.tile(np.arange(3), 2000)
    w, cuts = toxicity.fit_ordinal(row, col, x.ravel(), grade, 3, l2=1e-5, rounds=600)
    assert np.allclose(w, [2, -1, 0], atol=0.25) and np.allclose(cuts, [-1, 0.5, 2], atol=0.3)


def test_stages_keep_each_row(spark, sf_dir):
    """Null and repeated doc_ids: every stage keeps, drops and rewrites rows by their own texts."""
    ok = [" ".join(f"{c}{n}" for n in range(60)) for c in "abcdef"]
    item = spark.read.parquet(f"{sf_dir}/benchmark.parquet").orderBy("item_id").first().text
    rows = [(1, ok[0]), (1, ok[0]), (None, ok[1]), (None, ok[2]), (2, ok[3]), (2, ok[4]), (None, ok[4]), (3, f"{ok[5]} {item}"), (3, ok[5]), (None, f"own {item}"), (4, "short"), (4, "short"), (5, None), (5, None), (6, " \n"), (6, " \n"), (None, ""), (None, "")]
    docs = spark.createDataFrame([(i, t, "en", len(t or ""), "clash", n) for n, (i, t) in enumerate(rows)], "doc_id long, text string, lang string, n_chars long, spans string, z int").repartition(3)

    def kept(df):
        assert df.columns == docs.columns
        return sorted(r.z for r in df.collect())

    assert kept(queries.quality_stage(spark, docs, sf_dir)) == list(range(9))
    found = kept(queries.near_dup_stage(spark, docs, sf_dir))
    assert len(found) == 13 and {2, 3, 4, 5, 16, 17} <= set(found) and 6 not in found
    assert all(len({a, b} & set(found)) == 1 for a, b in ((0, 1), (10, 11), (12, 13), (14, 15)))
    assert kept(queries.decontaminate_stage(spark, docs, sf_dir)) == [n for n in range(18) if n not in (7, 9)]
    out = {r.z: r for r in queries.substring_stage(spark, docs, sf_dir).collect()}
    want = plain_substring(dict(enumerate(t for _, t in rows)), 35)
    assert sorted(out) == list(range(18))
    for n, (i, text) in enumerate(rows):
        words = WHITE.findall(out[n].text or "")
        assert (out[n].doc_id, out[n].lang, out[n].spans) == (i, "en", "clash") and out[n].n_chars == (None if text is None else len(out[n].text))
        assert hashlib.sha256(" ".join(words).encode()).hexdigest() == want[n][2] and (want[n][1] or out[n].text == text)


@pytest.mark.parametrize("stage,n", [("quality_stage", None), ("near_dup_stage", 12), ("substring_stage", 14), ("decontaminate_stage", 14)])
def test_stages_on_the_nasty_table(spark, sf_dir, nasty, stage, n):
    found = getattr(queries, stage)(spark, nasty, sf_dir)
    assert found.schema == nasty.schema
    ids = [r.doc_id for r in found.collect()]
    assert len(ids) == (sum(r.kept for r in quality.quality_rules(nasty).collect()) if n is None else n)
    assert n is None or (ids.count(None), ids.count(12)) == (1, 1 if stage == "near_dup_stage" else 2)


def test_pipeline(spark, sf_dir):
    import corpus_pipeline

    rows = spark.read.parquet(f"{sf_dir}/documents.parquet")
    texts = {r.doc_id: r.text for r in rows.collect()}
    kept = {i for i, r in got(quality.quality_rules(rows)).items() if r.kept}
    docs = rows.where(rows.doc_id.isin(list(kept)))
    heads = {r.doc_id for r in near_dup.near_duplicates(docs).collect() if r.doc_id == r.class_id}
    words = {i: WHITE.findall(texts[i]) for i in heads}
    count = Counter(tuple(w[a : a + 35]) for w in words.values() for a in range(len(w) - 34))
    left = {}
    for i, w in words.items():
        gone = {b for a in range(len(w) - 34) if count[tuple(w[a : a + 35])] > 1 for b in range(a, a + 35)}
        left[i] = " ".join(x for n, x in enumerate(w) if n not in gone) if gone else texts[i]
    cleaned = spark.createDataFrame(list(left.items()), "doc_id long, text string")
    bad = {r.doc_id for r in decontaminate.contaminated(cleaned, spark.read.parquet(f"{sf_dir}/benchmark.parquet")).collect()}
    c = bpe.codec(*queries._ranks())
    want = {i: hashlib.sha256(np.array(c.library.encode_ordinary(t), "<u4").tobytes()).hexdigest() for i, t in left.items() if i not in bad}
    assert {i: r.ids_sha256 for i, r in got(corpus_pipeline.run(spark, sf_dir)).items()} == want
