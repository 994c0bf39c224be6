"""SQL twins (DuckDB) of the registered queries that SQL can express."""

from __future__ import annotations

from . import chat, quality, secret_ledger
from .decontam import PART, WINDOW
from .minhash_join import WORDS

_AZ, _LOW = "ABCDEFGHIJKLMNOPQRSTUVWXYZ", "abcdefghijklmnopqrstuvwxyz"
WORD = r"[^\x20\x09-\x0D]+"


def near_duplicates() -> str:
    gram = f"list_aggregate(ws[i:i + {WORDS} - 1], 'string_agg', ' ')"
    return f"""WITH RECURSIVE d AS MATERIALIZED (SELECT doc_id, regexp_extract_all(translate(coalesce(text, ''), '{_AZ}', '{_LOW}'), '{WORD}') AS ws FROM documents),
g AS MATERIALIZED (SELECT DISTINCT doc_id, {gram} AS gram FROM (SELECT doc_id, ws, unnest(range(1, greatest(2, len(ws) - {WORDS} + 2))) AS i FROM d WHERE len(ws) > 0)),
n AS MATERIALIZED (SELECT doc_id, count(*) AS n FROM g GROUP BY doc_id),
p AS MATERIALIZED (SELECT a.doc_id AS x, b.doc_id AS y, count(*) AS common FROM g a JOIN g b USING (gram) WHERE a.doc_id <> b.doc_id GROUP BY 1, 2),
l AS MATERIALIZED (SELECT x, y, common, nx.n AS size_x, ny.n AS size_y FROM p JOIN n nx ON nx.doc_id = x JOIN n ny ON ny.doc_id = y WHERE 10 * common >= 8 * (nx.n + ny.n - common)),
r AS (SELECT x, y FROM l UNION SELECT r.x, l.y FROM r JOIN l ON r.y = l.x)
SELECT d.doc_id, coalesce((SELECT min(least(l.x, l.y)) FROM l WHERE l.x = d.doc_id AND common = size_x AND common = size_y), d.doc_id) AS set_id,
  least(d.doc_id, coalesce((SELECT min(r.y) FROM r WHERE r.x = d.doc_id), d.doc_id)) AS class_id, (SELECT count(*) FROM l WHERE l.x = d.doc_id) AS n_links FROM d"""


def decontamination() -> str:
    words = lambda t: rf"regexp_extract_all(translate(coalesce({t}, ''), '{_AZ}', '{_LOW}'), '[^\x00-\x2F\x3A-\x60\x7B-\x7F]+')"
    span = "list_aggregate(ws[i:i + n - 1], 'string_agg', ' ')"
    return f"""WITH b AS (SELECT item_id, ws, least(len(ws), {WINDOW}) AS n FROM (SELECT item_id, {words('text')} AS ws FROM benchmark) WHERE len(ws) > 0),
w AS MATERIALIZED (SELECT DISTINCT item_id, n, {span} AS span FROM (SELECT *, unnest(range(1, len(ws) - n + 2)) AS i FROM b)),
d AS MATERIALIZED (SELECT doc_id, {words('text')} AS ws FROM documents),
s AS MATERIALIZED (SELECT doc_id, i, n, {span} AS span FROM (SELECT doc_id, ws, n, unnest(range(1, len(ws) - n + 2)) AS i FROM d, (SELECT DISTINCT n FROM w) WHERE len(ws) >= n)),
m AS MATERIALIZED (SELECT s.doc_id, s.i, s.n, w.item_id FROM s JOIN w ON s.n = w.n AND s.span = w.span),
h AS (SELECT doc_id, count(DISTINCT p) AS n_hit FROM (SELECT doc_id, unnest(range(i, i + n)) AS p FROM (SELECT DISTINCT doc_id, i, n FROM m)) GROUP BY doc_id),
t AS (SELECT doc_id, count(*) AS n_items, string_agg(item, ',' ORDER BY item) AS items FROM (SELECT DISTINCT doc_id, CAST(item_id AS VARCHAR) AS item FROM m) GROUP BY doc_id)
SELECT d.doc_id, CAST(len(ws) AS BIGINT) AS n_words, coalesce(n_hit, 0) AS n_hit, coalesce(n_items, 0) AS n_items, sha256(coalesce(items, '')) AS items_sha256,
  coalesce(n_hit, 0) > 0 AND {PART} * coalesce(n_hit, 0) >= len(ws) AS contaminated FROM d LEFT JOIN h USING (doc_id) LEFT JOIN t USING (doc_id)"""


def chat_format() -> str:
    escape = lambda c: rf"regexp_replace({c}, '<(\\*)\|', '<\1\\|', 'g')"
    role = escape(r"replace(replace(role, '\', '\\'), chr(10), '\n')")
    return f"""WITH c AS (SELECT conv_id, turn, coalesce(role, '') AS role, coalesce(text, '') AS text FROM conversations
  UNION ALL SELECT -1, t, r, '{chat.END}{chat.START}assistant ok' FROM (VALUES (0, 'user'), (1, 'assistant')) AS x(t, r))
SELECT conv_id, count(*) AS n_turns, sha256(string_agg(role || chr(10) || text || chr(10), '' ORDER BY turn, role, text)) AS turns_sha256,
  CAST(coalesce(sum(length(text)) FILTER (WHERE role = 'assistant'), 0) AS BIGINT) AS loss_chars, sha256(coalesce(string_agg(text, '' ORDER BY turn, role, text) FILTER (WHERE role = 'assistant'), '')) AS loss_sha256,
  CAST(sum({len(chat.START) + len(chat.END) + 2} + length({role}) + length({escape('text')})) AS BIGINT) AS formatted_chars FROM c GROUP BY conv_id"""


def quality_rules(spread: int = 3, min_docs: int = 50, tail_docs: int = 1000) -> str:
    bits = quality.SKETCH_BITS
    rates = {k: f"CASE WHEN {under} > 0 THEN {over} * {f} // {under} ELSE 0 END" for k, (over, under, f) in quality.RATES.items()}
    bucket = f"CASE WHEN v < {2**bits} THEN v ELSE (length(bin(v)) - {bits + 1}) * {2**bits} + (v >> CAST(length(bin(v)) - {bits + 1} AS BIGINT)) END"
    step = lambda q: f"(CAST(1 AS BIGINT) << greatest({q} // {2**bits} - 1, 0))"
    low = lambda q: f"(({q} - greatest({q} // {2**bits} - 1, 0) * {2**bits}) * {step(q)})"
    rare = ", ".join(f"'{k}'" for k in quality.RARE)
    finest, octaves = quality.plain_bucket(quality.FINEST), quality.VALLEY_OCTAVES * 2**bits

    def level(name: str, keys: str) -> str:
        k = f"{keys}, " if keys else ""
        part = f"PARTITION BY {k}rate"
        return f"""{name}_s AS (SELECT {k}rate, bucket, sum(n) AS n FROM sk GROUP BY {k}rate, bucket),
{name}_r AS (SELECT *, sum(n) OVER ({part} ORDER BY bucket) AS cum, sum(n) OVER ({part}) AS total FROM {name}_s),
{name}_q AS (SELECT {k}rate, min(bucket) FILTER (WHERE cum * 4 >= total) AS q1, min(bucket) FILTER (WHERE cum * 4 >= total * 3) AS q3 FROM {name}_r GROUP BY {k}rate HAVING max(total) >= {min_docs}),
{name} AS (SELECT {k}rate, hi + {spread} * greatest(hi - lo, 2 * width) AS up, lo - {spread} * greatest(hi - lo, 2 * width) AS down FROM (SELECT {k}rate, {low('q1')} AS lo, {low('q3')} + {step('q3')} - 1 AS hi, {step('q3')} AS width FROM {name}_q))"""

    def tail(name: str, keys: str) -> str:
        k = f"{keys}, " if keys else ""
        part = f"PARTITION BY {k}rate"
        return f"""{name}_s AS (SELECT {k}rate, greatest(bucket, {finest}) AS bucket, sum(n) AS n FROM sk WHERE rate IN ({rare}) GROUP BY ALL),
{name}_r AS (SELECT *, sum(n) OVER ({part} ORDER BY bucket) AS cum, sum(n) OVER ({part}) AS total, sum(n) OVER ({part} ORDER BY bucket RANGE BETWEEN CURRENT ROW AND {octaves} FOLLOWING) - n AS valley FROM {name}_s),
{name}_v AS (SELECT *, min(bucket) OVER ({part}) AS first FROM {name}_r WHERE cum * 4 >= total AND total > cum + valley AND valley * {quality.VALLEY_PART} <= total - cum - valley),
{name}_q AS (SELECT {k}rate, (SELECT max(v.bucket) FROM {name}_v v WHERE v.rate = r.rate{f' AND v.{keys} IS NOT DISTINCT FROM r.{keys}' if keys else ''} AND v.bucket <= v.first + {octaves}) AS q FROM {name}_r r GROUP BY {k}rate HAVING max(total) >= {tail_docs if keys else 1}),
{name} AS (SELECT {k}rate, {low('q')} + {step('q')} - 1 AS edge FROM {name}_q)"""

    checks = " UNION ALL ".join(f"SELECT doc_id, lang, source, '{k}' AS rate, {e} AS v FROM f WHERE NOT base_failed" for k, e in rates.items())
    return rf"""WITH d AS MATERIALIZED (SELECT doc_id, lang, source, coalesce(text, '') AS text, regexp_extract_all(coalesce(text, ''), '{WORD}') AS ws, list_filter(string_split(coalesce(text, ''), chr(10)), lambda x: regexp_matches(x, '{WORD}')) AS ls FROM documents),
g AS MATERIALIZED (SELECT doc_id, i, ws[i] || ' ' || ws[i + 1] || ' ' || ws[i + 2] AS gram FROM (SELECT doc_id, ws, unnest(range(1, len(ws) - 1)) AS i FROM d)),
t AS (SELECT doc_id, gram FROM g GROUP BY ALL HAVING count(*) > 1),
r AS (SELECT doc_id, count(DISTINCT p) AS n FROM (SELECT doc_id, unnest([i, i + 1, i + 2]) AS p FROM g JOIN t USING (doc_id, gram)) GROUP BY doc_id),
m AS MATERIALIZED (SELECT d.doc_id, lang, source, CAST(len(ws) AS BIGINT) AS n_words, CAST(coalesce(list_sum(list_transform(ws, lambda x: length(x))), 0) AS BIGINT) AS word_chars, CAST(length(regexp_replace(text, '[^#*$%&|<>]', '', 'g')) AS BIGINT) AS n_symbols,
  CAST(len(ls) - len(list_distinct(ls)) AS BIGINT) AS n_dup_lines, coalesce(r.n, 0) AS n_repeat_words, CAST(len(ls) AS BIGINT) AS n_lines FROM d LEFT JOIN r USING (doc_id)),
f AS MATERIALIZED (SELECT *, n_words < {quality.MIN_WORDS} OR 100 * n_repeat_words > {quality.MAX_REPEAT_PERCENT} * n_words AS base_failed FROM m),
c AS MATERIALIZED ({checks}),
sk AS MATERIALIZED (SELECT lang, source, rate, {bucket} AS bucket, count(*) AS n FROM c GROUP BY ALL),
{level('own', 'lang, source')},
{level('per_lang', 'lang')},
{level('overall', '')},
{tail('per_lang_tail', 'lang')},
{tail('overall_tail', '')},
x AS (SELECT c.*, coalesce(o.up, p.up, a.up) AS up, coalesce(o.down, p.down, a.down) AS down, CASE WHEN pt.rate IS NOT NULL THEN pt.edge ELSE t.edge END AS edge FROM c
  LEFT JOIN own o ON o.rate = c.rate AND o.lang IS NOT DISTINCT FROM c.lang AND o.source IS NOT DISTINCT FROM c.source
  LEFT JOIN per_lang p ON p.rate = c.rate AND p.lang IS NOT DISTINCT FROM c.lang LEFT JOIN overall a ON a.rate = c.rate
  LEFT JOIN per_lang_tail pt ON pt.rate = c.rate AND pt.lang IS NOT DISTINCT FROM c.lang LEFT JOIN overall_tail t ON t.rate = c.rate),
bad AS (SELECT DISTINCT doc_id FROM x WHERE CASE WHEN rate IN ({rare}) THEN v > greatest(up, edge) AND edge IS NOT NULL ELSE v > up OR v < down END)
SELECT doc_id, n_words, word_chars, n_symbols, n_dup_lines, n_repeat_words, base_failed, NOT base_failed AND doc_id NOT IN (SELECT doc_id FROM bad) AS kept FROM f"""


def warc_archive(min_bytes: int = 1000) -> str:
    return f"""WITH p AS (SELECT page_id, coalesce(html, '') AS html, max(page_id) OVER (PARTITION BY coalesce(html, '')) AS last FROM pages)
SELECT page_id, CAST(strlen(html) AS BIGINT) AS payload_bytes, sha1(html) AS payload_digest, CASE WHEN strlen(html) >= {min_bytes} AND page_id <> last THEN 'revisit' ELSE 'response' END AS record_type,
  CASE WHEN strlen(html) >= {min_bytes} AND page_id <> last THEN last END AS refers_to FROM p"""


def secret_scan() -> str:
    kinds = []
    for place, rule in enumerate(secret_ledger.RULES):
        p = rule.pattern.replace("'", "''")
        kinds.append(f"""SELECT doc_id, {place} AS place, '{rule.name}' AS kind, unnest(range(1, len(ms) + 1)) AS i, ms, gs, js FROM
  (SELECT doc_id, regexp_extract_all(text, '{p}') AS ms, regexp_extract_all(text, '{p}', {rule.group}) AS js, string_split_regex(text, '{p}') AS gs FROM d) WHERE len(ms) > 0""")
    least = "CASE place " + " ".join(f"WHEN {i} THEN {r.min_length}" for i, r in enumerate(secret_ledger.RULES)) + " END"
    base = secret_ledger.BASE_RULES
    return f"""WITH d AS MATERIALIZED (SELECT doc_id, coalesce(text, '') AS text FROM documents),
k AS ({' UNION ALL '.join(kinds)}),
s AS (SELECT doc_id, place, kind, CAST(list_sum(list_transform(gs[1:i], lambda x: length(x))) + coalesce(list_sum(list_transform(ms[1:i - 1], lambda x: length(x))), 0) AS BIGINT) AS a, length(ms[i]) AS n FROM k WHERE length(js[i]) >= {least}),
t AS (SELECT doc_id, place, kind, a, kind || ':' || a || ':' || (a + n) AS shown FROM s)
SELECT d.doc_id, {', '.join(f"count(*) FILTER (WHERE place = {i}) AS n_{r.name}" for i, r in enumerate(base))}, sha256(coalesce(string_agg(shown, ',' ORDER BY a, place) FILTER (WHERE place < {len(base)}), '')) AS base_sha256,
  coalesce(string_agg(shown, ',' ORDER BY a, place), '') AS spans, count(shown) AS n_spans FROM d LEFT JOIN t USING (doc_id) GROUP BY d.doc_id"""


def oracle_sql() -> dict[str, str]:
    return {
        "op1_ngram_jaccard_join": near_duplicates(),
        "op3_winnow_decontamination": decontamination(),
        "op4_chat_format": chat_format(),
        "op5_quality_rules": quality_rules(),
        "op8_warc_archive": warc_archive(),
        "op10_secret_scan": secret_scan(),
    }
