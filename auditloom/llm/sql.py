"""The SQL that checks the text queries that SQL can express; written from their contracts, apart from the operators."""

from __future__ import annotations

from . import licenses, quality, urls

#: Words between white space, and words of letters and digits.
SPACED, PLAIN = r"[^\x20\x09-\x0D]+", r"[^\x00-\x2F\x3A-\x60\x7B-\x7F]+"
_LOWER = "translate(coalesce(text, ''), 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz')"
_PLAIN_WORDS = f"SELECT doc_id, regexp_extract_all({_LOWER}, '{PLAIN}') AS w FROM documents"


def _quote(text: str) -> str:
    return "'" + text.replace("'", "''") + "'"


def license_scan() -> str:
    """Rare words are ranked by document frequency in SQL too; starts on which two of them agree are verified."""
    held = licenses.templates()
    words = ", ".join(f"({n}, {at}, {_quote(w)})" for n, t in enumerate(held) for at, w in enumerate(t["words"]))
    facts = ", ".join(f"({n}, {_quote(t['label'])}, {str(t['base']).lower()}, {len(t['words'])}, {t['slack']}, {len(set(t['words']))})" for n, t in enumerate(held))
    keys = ", ".join(f"({n}, {_quote(k)})" for n, t in enumerate(held) for k in t["keys"])
    return f"""WITH d AS ({_PLAIN_WORDS}), tw(t, spot, word) AS (VALUES {words}), tf(t, label, base, n, slack, kinds) AS (VALUES {facts}), tk(t, phrase) AS (VALUES {keys}),
 df AS (SELECT word, count(*) AS df FROM (SELECT unnest(list_distinct(w)) AS word FROM d) WHERE word IN (SELECT word FROM tw) GROUP BY ALL),
 rare AS (SELECT t, word FROM (SELECT t, word, row_number() OVER (PARTITION BY t ORDER BY df, min(spot)) AS place FROM tw JOIN df USING (word) GROUP BY t, word, df) WHERE place <= {licenses.RARE_WORDS}),
 spots AS (SELECT doc_id, unnest(w) AS word, generate_subscripts(w, 1) - 1 AS i FROM d),
 starts AS (SELECT doc_id, t, i - spot AS start FROM spots JOIN tw USING (word) JOIN rare USING (t, word) GROUP BY ALL HAVING count(*) >= {licenses.AGREEING}),
 spans AS (SELECT doc_id, t, start, label, base, kinds, w[greatest(start - slack, 0) + 1 : greatest(start + n + slack, 0)] AS span FROM starts JOIN tf USING (t) JOIN d USING (doc_id)),
 found AS (SELECT s.* FROM spans s JOIN (SELECT s.doc_id, s.t, s.start FROM spans s JOIN tk USING (t) GROUP BY ALL HAVING bool_and(contains(' ' || array_to_string(span, ' ') || ' ', ' ' || phrase || ' '))) USING (doc_id, t, start)),
 shares AS (SELECT doc_id, t, start, count(DISTINCT x.word)::DOUBLE / any_value(kinds) AS share FROM (SELECT doc_id, t, start, kinds, unnest(span) AS word FROM found) x JOIN tw USING (t, word) GROUP BY ALL),
 told AS (SELECT doc_id, count(*) FILTER (WHERE base) AS n_base, min(start) FILTER (WHERE base) AS first_word, max(start) FILTER (WHERE base) AS last_word,
  string_agg(DISTINCT label, ',' ORDER BY label) FILTER (WHERE base) AS base_labels, string_agg(DISTINCT label, ',' ORDER BY label) AS labels, max(share) AS score FROM found JOIN shares USING (doc_id, t, start) GROUP BY doc_id)
 SELECT doc_id, len(w)::BIGINT AS n_words, coalesce(n_base, 0)::BIGINT AS n_base, first_word::BIGINT AS first_word, last_word::BIGINT AS last_word, coalesce(base_labels, '') AS base_labels, coalesce(labels, '') AS labels, coalesce(score, 0)::DOUBLE AS score
 FROM d LEFT JOIN told USING (doc_id)"""


def near_duplicates() -> str:
    """All pairs of different texts that share a shingle, exactly; classes by reachability. doc_ids must differ."""
    return f"""WITH RECURSIVE d AS ({_PLAIN_WORDS}), same AS (SELECT min(doc_id) AS rep, w FROM d WHERE len(w) > 0 GROUP BY w),
 g AS (SELECT rep, CASE WHEN len(w) < 5 THEN w ELSE w[i : i + 4] END AS s, count(*) AS c FROM (SELECT rep, w, unnest(range(1, greatest(len(w) - 3, 2))) AS i FROM same) GROUP BY ALL),
 size AS (SELECT rep, sum(c) AS n FROM g GROUP BY rep),
 shared AS (SELECT a.rep AS a, b.rep AS b, sum(least(a.c, b.c)) AS n FROM g a JOIN g b ON a.s = b.s AND a.rep < b.rep GROUP BY ALL),
 links AS (SELECT a, b FROM shared JOIN size x ON x.rep = a JOIN size y ON y.rep = b WHERE 10 * shared.n >= 8 * (x.n + y.n - shared.n)),
 sides AS (SELECT a, b FROM links UNION SELECT b, a FROM links),
 reach AS (SELECT rep AS a, rep AS b FROM same UNION SELECT reach.a, sides.b FROM reach JOIN sides ON reach.b = sides.a),
 class AS (SELECT a AS rep, min(b) AS class_id FROM reach GROUP BY a)
 SELECT doc_id, coalesce(class_id, doc_id) AS class_id, len(d.w)::BIGINT AS n_words FROM d LEFT JOIN same ON same.w = d.w LEFT JOIN class USING (rep)"""


def substring_dedup(k: int = 35) -> str:
    return f"""WITH d AS (SELECT doc_id, regexp_extract_all(coalesce(text, ''), '{SPACED}') AS w FROM documents),
 runs AS (SELECT doc_id, i, md5(array_to_string(w[i : i + {k - 1}], ' ')) AS run FROM (SELECT doc_id, w, unnest(range(1, greatest(len(w) - {k - 2}, 1))) AS i FROM d)),
 dup AS (SELECT doc_id, i FROM (SELECT *, count(*) OVER (PARTITION BY run) AS c FROM runs) WHERE c > 1),
 spots AS (SELECT doc_id, unnest(w) AS word, generate_subscripts(w, 1) AS i FROM d),
 gone AS (SELECT doc_id, i, word, max(dup.i IS NOT NULL) OVER (PARTITION BY doc_id ORDER BY i ROWS BETWEEN {k - 1} PRECEDING AND CURRENT ROW) AS gone FROM spots LEFT JOIN dup USING (doc_id, i)),
 kept AS (SELECT doc_id, count(*) FILTER (WHERE gone) AS n_removed, string_agg(word, ' ' ORDER BY i) FILTER (WHERE NOT gone) AS kept FROM gone GROUP BY doc_id)
 SELECT doc_id, len(w)::BIGINT AS n_words, coalesce(n_removed, 0)::BIGINT AS n_removed, sha256(coalesce(kept, '')) AS kept_sha256 FROM d LEFT JOIN kept USING (doc_id)"""


def quality_rules() -> str:
    lengths = (3, *quality.GRAM_PERCENT)
    own = ", ".join(f"coalesce(chars[{n}], 0)::BIGINT AS dup_chars_{n}" for n in quality.GRAM_PERCENT)
    bad = " OR ".join(f"100 * dup_chars_{n} > {most} * word_chars" for n, most in quality.GRAM_PERCENT.items())
    return f"""WITH d AS (SELECT doc_id, coalesce(text, '') AS text, regexp_extract_all(coalesce(text, ''), '{SPACED}') AS w FROM documents),
 g AS (SELECT doc_id, n, i, array_to_string(w[i : i + n - 1], ' ') AS gram FROM (SELECT doc_id, w, n, unnest(range(1, greatest(len(w) - n + 2, 1))) AS i FROM d CROSS JOIN (SELECT unnest({list(lengths)}) AS n))),
 dup AS (SELECT DISTINCT doc_id, n, unnest(range(i, i + n)) AS j FROM (SELECT *, count(*) OVER (PARTITION BY doc_id, n, gram) AS c FROM g) WHERE c > 1),
 inside AS (SELECT doc_id, map_from_entries(list((n, words))) AS words, map_from_entries(list((n, size))) AS chars FROM (SELECT doc_id, n, count(*) AS words, sum(length(w[j])) AS size FROM dup JOIN d USING (doc_id) GROUP BY ALL) GROUP BY doc_id),
 l AS (SELECT doc_id, count(*) AS n_lines, count(*) FILTER (WHERE place > 1) AS n_dup_lines, coalesce(sum(length(line)) FILTER (WHERE place > 1), 0) AS dup_line_chars
  FROM (SELECT doc_id, line, row_number() OVER (PARTITION BY doc_id, line) AS place FROM (SELECT doc_id, unnest(string_split(text, chr(10))) AS line FROM d) WHERE regexp_matches(line, '{SPACED}')) GROUP BY doc_id),
 m AS (SELECT doc_id, length(text) AS size, len(w)::BIGINT AS n_words, length(array_to_string(w, ''))::BIGINT AS word_chars, length(regexp_replace(text, '[^#*$%&|<>]', '', 'g'))::BIGINT AS n_symbols, coalesce(n_dup_lines, 0)::BIGINT AS n_dup_lines,
  coalesce(words[3], 0)::BIGINT AS n_repeat_words, coalesce(n_lines, 0)::BIGINT AS n_lines, coalesce(dup_line_chars, 0)::BIGINT AS dup_line_chars, {own} FROM d LEFT JOIN inside USING (doc_id) LEFT JOIN l USING (doc_id)),
 f AS (SELECT *, n_words < 50 OR 100 * n_repeat_words > 50 * n_words AS base_failed FROM m)
 SELECT * EXCLUDE (size), NOT base_failed AND NOT (100 * dup_line_chars > {quality.LINE_CHARS_PERCENT} * size OR 100 * n_dup_lines > {quality.LINES_PERCENT} * n_lines OR {bad}) AS kept FROM f"""


def chat_format() -> str:
    own = r"\### Assistant: </turn> ok"

    def escaped(c: str) -> str:
        return rf"""replace(replace(replace(replace({c}, '\', '\\'), '"', '\"'), '</turn>', '\</turn>'), '<turn ', '\<turn ')"""

    return f"""WITH r AS (SELECT conv_id, turn, coalesce(role, '') AS role, coalesce(text, '') AS text FROM conversations UNION ALL SELECT -7, 0, 'user', '{own}' UNION ALL SELECT -7, 0, 'assistant', '{own}'),
 s AS (SELECT conv_id, CASE WHEN conv_id = -7 AND role = 'assistant' THEN 1 ELSE turn END AS turn, role, text FROM r)
 SELECT conv_id, count(*) AS n_turns, sha256(string_agg(role || chr(10) || text || chr(10), '' ORDER BY turn NULLS FIRST, role, text)) AS turns_sha256, coalesce(sum(length(text)) FILTER (WHERE role = 'assistant'), 0)::BIGINT AS loss_chars,
 sha256(coalesce(string_agg(text, '' ORDER BY turn NULLS FIRST, role, text) FILTER (WHERE role = 'assistant'), '')) AS loss_sha256,
 sum(length({escaped('role')}) + length({escaped('text')}) + {len('<turn role="">') + 1 + len('</turn>') + 2})::BIGINT AS formatted_chars FROM s GROUP BY conv_id"""


def url_filter() -> str:
    """Rules by their length, then the two models by counts of one to four characters, and the threshold from held-out URLs."""
    rules = ", ".join(f"({_quote(r)}, {_quote(v)}, {_quote(r.partition('/')[0])}, {_quote('/' + r.partition('/')[2])})" for v, r in urls.RULES)
    order, prior = urls.ORDER, urls.PRIOR
    levels = []
    for n in range(1, order + 2):
        p, q = (f"1.0::DOUBLE / {urls.ALPHABET}",) * 2 if n == 1 else ("lower.p", "lower.q")
        joined = "" if n == 1 else f" JOIN l{n - 1} AS lower ON lower.g = substr(m.g, 2)"
        levels.append(
            f"c{n} AS (SELECT substr(gram, {order + 2 - n}, {n}) AS g, sum(allow) AS allow, sum(block) AS block FROM counts GROUP BY ALL), l{n} AS (SELECT m.g, (allow + {prior}::DOUBLE * {p}) / (all_allow + {prior}::DOUBLE) AS p, (block + {prior}::DOUBLE * {q}) / (all_block + {prior}::DOUBLE) AS q "
            f"FROM (SELECT *, sum(allow) OVER w AS all_allow, sum(block) OVER w AS all_block FROM c{n} WINDOW w AS (PARTITION BY substr(g, 1, {n - 1}))) m{joined})"
        )
    return f"""WITH r(rule, verdict, name, start) AS (VALUES {rules}), u AS (SELECT page_id, coalesce(url, '') AS key, CASE WHEN contains(url, '://') THEN substr(url, instr(url, '://') + 3) ELSE '' END AS rest FROM pages),
 h AS (SELECT page_id, key, translate(regexp_extract(rest, '^[^/?#]*'), 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz') AS host, regexp_extract(rest, '^[^/?#]*([^?#]*)', 1) AS path FROM u),
 named AS (SELECT h.*, (SELECT max_by(rule, length(rule)) FROM r WHERE (host = name OR ends_with(host, '.' || name)) AND starts_with(path, start)) AS rule FROM h),
 keys AS (SELECT key, count(*) AS n, any_value(verdict) AS taught, ('0x' || substr(md5(key), 1, 8))::BIGINT % 5 = 0 AS apart FROM named LEFT JOIN r USING (rule) GROUP BY key),
 grams AS (SELECT key, substr(padded, i, {order + 1}) AS gram FROM (SELECT key, '{'^' * order}' || key || '$' AS padded, unnest(range(1, length(key) + 2)) AS i FROM keys)),
 counts AS (SELECT gram, coalesce(sum(n) FILTER (WHERE taught = 'allow' AND NOT apart), 0) AS allow, coalesce(sum(n) FILTER (WHERE taught = 'block' AND NOT apart), 0) AS block FROM grams JOIN keys USING (key) GROUP BY gram),
 {", ".join(levels)},
 scored AS (SELECT key, round(avg(ln(p / q)), 9) AS score FROM grams JOIN l{order + 1} ON g = gram GROUP BY key),
 told AS (SELECT taught, apart, score, n FROM scored JOIN keys USING (key) WHERE taught IS NOT NULL), enough AS (SELECT count(DISTINCT taught) = 2 AS apart FROM told WHERE apart),
 m AS (SELECT taught, sum(score * n) / sum(n) AS mean, sqrt(greatest(1e-6, sum(score * score * n) / sum(n) - (sum(score * n) / sum(n)) ** 2)) AS dev FROM told, enough WHERE told.apart OR NOT enough.apart GROUP BY taught),
 cut AS (SELECT (a.mean * b.dev + b.mean * a.dev) / (a.dev + b.dev) AS least FROM m a JOIN m b ON a.taught = 'allow' AND b.taught = 'block')
 SELECT page_id, host, path, rule, coalesce(verdict, CASE WHEN (SELECT count(*) FROM cut) = 0 OR score >= (SELECT least FROM cut) THEN 'allow' ELSE 'block' END) AS verdict FROM named LEFT JOIN r USING (rule) JOIN scored USING (key)"""


ORACLES = {"op3_license_scan": license_scan(), "op4_near_duplicates": near_duplicates(), "op5_substring_dedup": substring_dedup(), "op6_quality_rules": quality_rules(), "op8_url_filter": url_filter(), "op9_chat_format": chat_format()}
