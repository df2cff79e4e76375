"""SQL that checks document operators on the given tables, written apart from them."""

from __future__ import annotations

from .quality import MAX_REPEAT_PERCENT, MIN_WORDS
from .urls import RULES

_LOWERED = "translate({}, 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz')"
_BLANK = r"[^\x20\x09-\x0D]+"
_ALNUM = r"[^\x00-\x2F\x3A-\x60\x7B-\x7F]+"

#: crc32 of an id's decimal text, bit by bit: bytes go in by exclusive or, each followed by eight shifts.
_CRC = (
    "xor(list_reduce(list_prepend(4294967295, flatten(list_transform(string_split(CAST({} AS VARCHAR), ''), lambda c: list_prepend(CAST(ascii(c) AS BIGINT), [-1, -1, -1, -1, -1, -1, -1, -1])))), "
    "lambda s, x: CASE WHEN x >= 0 THEN xor(s, x) WHEN s % 2 = 1 THEN xor(s // 2, 3988292384) ELSE s // 2 END), 4294967295)"
)

DECONTAMINATE = f"""
WITH d AS (SELECT row_number() OVER () AS r, doc_id, regexp_extract_all({_LOWERED.format("coalesce(text, '')")}, '{_ALNUM}') AS w FROM documents),
i AS (SELECT DISTINCT CAST(item_id AS VARCHAR) AS item, regexp_extract_all({_LOWERED.format("text")}, '{_ALNUM}') AS w FROM benchmark WHERE item_id IS NOT NULL AND text IS NOT NULL),
g AS (SELECT DISTINCT item, list_slice(w, k, k + 12) AS win FROM i, unnest(range(1, greatest(1, len(w) - 12) + 1)) t(k) WHERE len(w) > 0),
s AS (SELECT DISTINCT len(win) AS size FROM g),
p AS (SELECT r, k, size, list_slice(w, k, k + size - 1) AS win FROM (SELECT * FROM d, s) x, unnest(range(1, len(w) - size + 2)) t(k)),
hits AS (SELECT r, k, size, item FROM p JOIN g USING (win)),
cover AS (SELECT r, count(DISTINCT k + j) AS n FROM hits, unnest(range(0, size)) u(j) GROUP BY r),
items AS (SELECT r, count(*) AS n, string_agg(item, ',' ORDER BY item) AS names FROM (SELECT DISTINCT r, item FROM hits) GROUP BY r)
SELECT doc_id, CAST(len(w) AS BIGINT) AS n_words, CAST(coalesce(cover.n, 0) AS BIGINT) AS n_hit, CAST(coalesce(items.n, 0) AS BIGINT) AS n_items,
  sha256(coalesce(names, '')) AS items_sha256, coalesce(cover.n, 0) > 0 AND 20 * coalesce(cover.n, 0) >= len(w) AS contaminated
FROM d LEFT JOIN cover USING (r) LEFT JOIN items USING (r)
"""

SUBSTRINGS = f"""
WITH d AS (SELECT row_number() OVER () AS r, doc_id, regexp_extract_all(coalesce(text, ''), '{_BLANK}') AS w FROM documents),
p AS (SELECT r, doc_id, k, md5(array_to_string(list_slice(w, k, k + 49), ' ')) AS h FROM d, unnest(range(1, len(w) - 48)) t(k)),
gone AS (SELECT DISTINCT r, k + j AS place FROM (SELECT r, k FROM p JOIN (SELECT h, min(doc_id) AS least FROM p GROUP BY h) USING (h) WHERE least < doc_id), unnest(range(0, 50)) u(j)),
n AS (SELECT r, count(*) AS removed FROM gone GROUP BY r),
kept AS (SELECT r, string_agg(word, ' ' ORDER BY place) AS text FROM (SELECT r, unnest(w) AS word, unnest(range(1, len(w) + 1)) AS place FROM d) ANTI JOIN gone USING (r, place) GROUP BY r)
SELECT doc_id, CAST(len(w) AS BIGINT) AS n_words, CAST(coalesce(removed, 0) AS BIGINT) AS n_removed, sha256(coalesce(kept.text, '')) AS kept_sha256
FROM d LEFT JOIN n USING (r) LEFT JOIN kept USING (r)
"""

QUALITY_BASE = f"""
WITH d AS (SELECT row_number() OVER () AS r, doc_id, coalesce(text, '') AS t, regexp_extract_all(coalesce(text, ''), '{_BLANK}') AS w FROM documents),
p AS (SELECT r, k, list_slice(w, k, k + 2) AS win FROM d, unnest(range(1, len(w) - 1)) t(k)),
again AS (SELECT r, count(DISTINCT k + j) AS n FROM (SELECT r, k, count(*) OVER (PARTITION BY r, win) AS times FROM p) q, unnest(range(0, 3)) u(j) WHERE times > 1 GROUP BY r),
lines AS (SELECT r, count(*) - count(DISTINCT line) AS n FROM (SELECT r, unnest(string_split(t, chr(10))) AS line FROM d) WHERE regexp_matches(line, '{_BLANK}') GROUP BY r),
c AS (SELECT doc_id, CAST(len(w) AS BIGINT) AS n_words, CAST(coalesce(length(array_to_string(w, '')), 0) AS BIGINT) AS word_chars, CAST(length(regexp_replace(t, '[^#*$%&|<>]', '', 'g')) AS BIGINT) AS n_symbols,
  CAST(coalesce(lines.n, 0) AS BIGINT) AS n_dup_lines, CAST(coalesce(again.n, 0) AS BIGINT) AS n_repeat_words FROM d LEFT JOIN again USING (r) LEFT JOIN lines USING (r))
SELECT *, n_words < {MIN_WORDS} OR 100 * n_repeat_words > {MAX_REPEAT_PERCENT} * n_words AS base_failed FROM c
"""

_FITS = [
    (r, f"(host = '{r.host}' OR ends_with(host, '.{r.host}')) AND starts_with(path, '{r.path}')") for r in sorted(RULES, key=lambda r: -len(r.name))
]
LISTED_URLS = f"""
WITH u AS (SELECT page_id, {_LOWERED.format("regexp_extract(coalesce(url, ''), '(?s)^.*?://([^/?#]*)([^?#]*)', 1)")} AS host, regexp_extract(coalesce(url, ''), '(?s)^.*?://([^/?#]*)([^?#]*)', 2) AS path FROM pages)
SELECT *, CASE {" ".join(f"WHEN {test} THEN '{r.name}'" for r, test in _FITS)} END AS rule, CASE {" ".join(f"WHEN {test} THEN '{r.verdict}'" for r, test in _FITS)} END AS said FROM u
"""

UNIGRAM = f"""
WITH d AS (SELECT row_number() OVER () AS r, doc_id, {_CRC.format("doc_id")} % 7 = 2 AS held_out, list_append(regexp_extract_all({_LOWERED.format("coalesce(text, '')")}, '{_BLANK}'), ' ') AS w FROM documents),
t AS (SELECT r, held_out, unnest(w) AS token FROM d),
c AS (SELECT token, count(*) AS c FROM t WHERE NOT held_out GROUP BY token),
n AS (SELECT sum(c) AS total, count(*) AS v FROM c),
s AS (SELECT r, count(*) AS n_tokens, count(c) AS n_known, sum(log10((coalesce(c, 0) + 1.0) / (total + v + 1.0))) AS base FROM t LEFT JOIN c USING (token), n GROUP BY r)
SELECT doc_id, held_out, n_tokens, n_known, CAST(total AS BIGINT) AS train_tokens, round(base, 4) AS base_score FROM s JOIN d USING (r), n
"""
