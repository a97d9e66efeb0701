"""SQL for the training-data queries that SQL can say, for DuckDB over the same tables."""

from __future__ import annotations

from fairshare.llm.quality_rules import RULES

#: Fixed value: words as DuckDB's expressions see them.
WORD = r"[^\x20\x09-\x0D]+"
_COMPONENTS = """reach AS (SELECT id AS a, id AS b FROM nodes UNION SELECT reach.a, link.b FROM reach JOIN link ON reach.b = link.a),
comp AS (SELECT a AS id, min(b) AS component_id FROM reach GROUP BY a)"""

WARC = """WITH p AS (SELECT page_id, coalesce(html, '') AS t FROM pages), q AS (SELECT page_id, strlen(t)::BIGINT AS n, sha256(t) AS h FROM p),
f AS (SELECT h, min(page_id) AS first FROM q WHERE n >= 100 GROUP BY h)
SELECT page_id, n AS payload_bytes, q.h AS payload_digest, CASE WHEN first <> page_id THEN 'revisit' ELSE 'response' END AS record_type, CASE WHEN first <> page_id THEN first END AS refers_to FROM q LEFT JOIN f ON q.h = f.h AND n >= 100"""

CHAT = r"""WITH c AS (SELECT conv_id, turn, coalesce(role, '') AS role, coalesce(text, '') AS text FROM (SELECT conv_id, turn, role, text FROM conversations UNION ALL SELECT -7, 0, 'user', '\### Assistant: </turn> ok' UNION ALL SELECT -7, 1, 'assistant', '\### Assistant: </turn> ok')),
g AS (SELECT conv_id, count(*) AS n_turns, sha256(string_agg(role || chr(10) || text || chr(10), '' ORDER BY turn, role, text)) AS turns_sha256, coalesce(string_agg(text, '' ORDER BY turn, role, text) FILTER (role = 'assistant'), '') AS lost,
sum(17 + length(role) + length(text) + length(regexp_replace(role || text, '[^\\<>]', '', 'g')))::BIGINT AS formatted_chars FROM c GROUP BY conv_id)
SELECT conv_id, n_turns, turns_sha256, length(lost) AS loss_chars, sha256(lost) AS loss_sha256, formatted_chars FROM g"""

VECTORS = f"""WITH RECURSIVE v AS (SELECT vec_id AS id, label, embedding::DOUBLE[] AS e FROM embeddings WHERE label IS NOT NULL AND embedding IS NOT NULL AND len(list_filter(embedding, lambda x: x IS NULL OR isnan(x) OR isinf(x))) = 0 AND len(list_filter(embedding, lambda x: x <> 0)) > 0),
link AS (SELECT a.id AS a, b.id AS b FROM v a JOIN v b ON a.label = b.label AND a.id <> b.id AND len(a.e) = len(b.e) AND list_cosine_similarity(a.e, b.e) >= 0.93),
nodes AS (SELECT vec_id AS id FROM embeddings), {_COMPONENTS}
SELECT id AS vec_id, (SELECT count(*) FROM link WHERE link.a = id) AS n_links, component_id, id = component_id AS kept FROM comp"""

JACCARD = rf"""WITH RECURSIVE w AS (SELECT doc_id AS id, regexp_extract_all(translate(coalesce(text, ''), 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz'), '{WORD}') AS w FROM documents),
sets AS (SELECT id, CASE WHEN len(w) = 0 THEN [] WHEN len(w) < 5 THEN [array_to_string(w, ' ')] ELSE list_distinct(list_transform(range(1, len(w) - 3), lambda i: array_to_string(w[i:i + 4], ' '))) END AS s FROM w),
sizes AS (SELECT id, len(s)::BIGINT AS n FROM sets), tokens AS (SELECT id, unnest(s) AS t FROM sets),
common AS (SELECT a.id AS a, b.id AS b, count(*) AS c FROM tokens a JOIN tokens b ON a.t = b.t AND a.id <> b.id GROUP BY 1, 2),
link AS (SELECT a, b FROM common JOIN sizes x ON x.id = a JOIN sizes y ON y.id = b WHERE 100 * c >= 75 * (x.n + y.n - c)),
nodes AS (SELECT id FROM sizes), {_COMPONENTS}
SELECT id AS doc_id, n AS n_shingles, component_id FROM sizes JOIN comp USING (id)"""

MIXING = rf"""WITH RECURSIVE d AS (SELECT doc_id, source, len(regexp_extract_all(coalesce(text, ''), '{WORD}'))::BIGINT AS size, md5('17:' || coalesce(doc_id::VARCHAR, 'null')) AS o FROM documents),
s AS (SELECT source, sum(size)::BIGINT AS n FROM d GROUP BY source),
ranked AS (SELECT source, n, [3, 1, 2][(row_number() OVER (ORDER BY source IS NULL, encode(source)) - 1) % 3 + 1]::DOUBLE AS w, 2e0 * n AS cap FROM s),
fill(round, clamped) AS (SELECT 0, []::VARCHAR[] UNION ALL
  SELECT round + 1, (SELECT list(coalesce(source, chr(0))) FROM ranked WHERE list_contains(fill.clamped, coalesce(source, chr(0)))
    OR (1.5e0 * (SELECT sum(n) FROM ranked) - coalesce((SELECT sum(cap) FROM ranked WHERE list_contains(fill.clamped, coalesce(source, chr(0)))), 0)) * w / (SELECT sum(w) FROM ranked WHERE NOT list_contains(fill.clamped, coalesce(source, chr(0)))) >= cap)
  FROM fill WHERE round < (SELECT count(*) FROM ranked)),
last AS (SELECT coalesce(clamped, []) AS clamped FROM fill ORDER BY round DESC LIMIT 1),
t AS (SELECT source, n, CASE WHEN list_contains(clamped, coalesce(source, chr(0))) THEN cap ELSE (1.5e0 * (SELECT sum(n) FROM ranked) - coalesce((SELECT sum(cap) FROM ranked, last WHERE list_contains(clamped, coalesce(source, chr(0)))), 0)) * w / (SELECT sum(w) FROM ranked, last WHERE NOT list_contains(clamped, coalesce(source, chr(0)))) END AS target FROM ranked, last),
p AS (SELECT d.*, n, target, CASE WHEN n > 0 THEN floor(target / n)::BIGINT ELSE 0 END AS whole, sum(size) OVER (PARTITION BY d.source ORDER BY o, doc_id, size ROWS UNBOUNDED PRECEDING) AS upto FROM d JOIN t ON d.source IS NOT DISTINCT FROM t.source)
SELECT doc_id, size, n AS source_size, target, (size * (whole + CASE WHEN size > 0 AND upto - size < target - whole * n AND abs(upto - (target - whole * n)) <= abs(upto - size - (target - whole * n)) THEN 1 ELSE 0 END))::BIGINT AS taken FROM p"""


def rules(risk: float = 0.02, error: float = 0.05) -> str:
    """Statistics, cutoffs by exact binomial tests in sequence, verdicts."""
    each, level = risk / len(RULES), error / len(RULES)
    chain, left = [], "marked"
    for r in RULES:
        c, hit = r.name, f"{r.scale} * {r.value} > cutoff * {r.base}"
        chain.append(f"""grid_{c}(pos, cutoff) AS (VALUES {", ".join(f"({k}, {x})" for k, x in enumerate(r.cutoffs))}),
lost_{c} AS (SELECT lang, pos, cutoff, count(*) FILTER (good) AS n, count(*) FILTER (good AND {hit}) AS k, count(*) FILTER (NOT good AND {hit}) AS caught FROM {left}, grid_{c} GROUP BY lang, pos, cutoff),
test_{c} AS (SELECT *, n > 0 AND CASE WHEN k >= n * {each!r} THEN 1e0 ELSE (SELECT sum(exp(lgamma(n + 1) - lgamma(j + 1) - lgamma(n - j + 1) + j * ln({each!r}) + (n - j) * ln(1 - {each!r}))) FROM range(k + 1) z(j)) END <= {level!r} / (SELECT count(DISTINCT coalesce(lang, chr(0))) FROM marked WHERE good) AS ok FROM lost_{c}),
run_{c} AS (SELECT *, bool_and(ok) OVER (PARTITION BY lang ORDER BY pos) AS still FROM test_{c}),
allow_{c} AS (SELECT lang, max(pos) AS strictest, max(caught) AS top, arg_min(pos, (-caught, pos)) AS lenient FROM run_{c} WHERE still GROUP BY lang),
cut_{c} AS (SELECT lang, cutoff AS cut FROM allow_{c}, grid_{c} WHERE top > 0 AND pos = (strictest + lenient) // 2),
left_{c} AS (SELECT m.* FROM {left} m LEFT JOIN cut_{c} c ON m.lang IS NOT DISTINCT FROM c.lang WHERE good OR NOT coalesce({r.scale} * {r.value} > cut * {r.base}, false))""")
        left = f"left_{c}"
    fails = " OR ".join(f"coalesce({r.scale} * {r.value} > (SELECT cut FROM cut_{r.name} c WHERE c.lang IS NOT DISTINCT FROM base.lang) * {r.base}, false)" for r in RULES)
    return rf"""WITH w AS (SELECT doc_id, lang, coalesce(text, '') AS t, regexp_extract_all(coalesce(text, ''), '{WORD}') AS w FROM documents),
l AS (SELECT *, list_filter(string_split(t, chr(10)), lambda x: regexp_matches(x, '{WORD}')) AS l, list_transform(range(1, len(w) - 1), lambda i: w[i] || ' ' || w[i + 1] || ' ' || w[i + 2]) AS g FROM w),
i AS (SELECT doc_id, unnest(g) AS g, generate_subscripts(g, 1) AS k FROM l),
r AS (SELECT doc_id, k FROM (SELECT doc_id, k, count(*) OVER (PARTITION BY doc_id, g) AS c FROM i) WHERE c > 1),
cov AS (SELECT doc_id, count(DISTINCT k + o) AS n FROM r, (VALUES (0), (1), (2)) x(o) GROUP BY doc_id),
stat AS (SELECT doc_id, lang, len(w)::BIGINT AS n_words, length(array_to_string(w, ''))::BIGINT AS word_chars, length(regexp_replace(t, '[^#*$%&|<>]', '', 'g'))::BIGINT AS n_symbols, len(l)::BIGINT AS n_lines, (len(l) - len(list_distinct(l)))::BIGINT AS n_dup_lines, coalesce(cov.n, 0)::BIGINT AS n_repeat_words FROM l LEFT JOIN cov USING (doc_id)),
base AS (SELECT *, n_words < 50 OR 100 * n_repeat_words > 50 * n_words AS base_failed FROM stat),
marked AS (SELECT base.*, q = 1 AS good FROM base JOIN (SELECT doc_id, min(quality) AS q FROM labels WHERE quality IS NOT NULL GROUP BY 1) y USING (doc_id) WHERE NOT base_failed),
{", ".join(chain)}
SELECT doc_id, n_words, word_chars, n_symbols, n_dup_lines, n_repeat_words, base_failed, NOT base_failed AND NOT ({fails}) AS kept FROM base"""


REPEATS = """WITH d AS (SELECT doc_id, hex(encode(coalesce(text, ''))) AS h, strlen(coalesce(text, ''))::BIGINT AS n FROM documents),
q AS (SELECT doc_id, n, h, unnest(range(0, n - 399, 512)) AS first FROM d),
c AS (SELECT doc_id, first, substr(h, 2 * first + 1, 2 * 911) AS piece, least(512, n - 399 - first) AS m FROM q),
x AS (SELECT doc_id, first + i AS s, md5(substr(piece, 2 * i + 1, 800)) AS k FROM (SELECT doc_id, first, piece, unnest(range(m)) AS i FROM c)),
hits AS (SELECT doc_id, s FROM (SELECT doc_id, s, count(*) OVER (PARTITION BY k) AS c FROM x) WHERE c > 1),
marked AS (SELECT doc_id, s, CASE WHEN s > lag(s) OVER (PARTITION BY doc_id ORDER BY s) + 400 THEN 1 ELSE 0 END AS fresh FROM hits),
runs AS (SELECT doc_id, run, min(s) AS a, max(s) + 400 AS b FROM (SELECT doc_id, s, sum(fresh) OVER (PARTITION BY doc_id ORDER BY s ROWS UNBOUNDED PRECEDING) AS run FROM marked) GROUP BY 1, 2),
parts AS (SELECT doc_id, a, b, lag(b, 1, 0) OVER (PARTITION BY doc_id ORDER BY a) AS f FROM runs),
cut AS (SELECT doc_id, sum(b - a)::BIGINT AS removed, count(*) AS spans, max(b) AS last, string_agg(substr(h, 2 * f + 1, 2 * (a - f)), '' ORDER BY a) AS kept FROM parts JOIN d USING (doc_id) GROUP BY 1)
SELECT d.doc_id, n AS n_bytes, coalesce(removed, 0) AS n_removed, coalesce(spans, 0) AS n_spans, sha256(unhex(CASE WHEN removed IS NULL THEN h ELSE coalesce(kept, '') || substr(h, 2 * last + 1) END)) AS kept_sha256 FROM d LEFT JOIN cut USING (doc_id)"""


def oracle_sql() -> dict[str, str]:
    return {"op3_warc_round_trip": WARC, "op5_chat_formatting": CHAT, "op6_vector_neardup": VECTORS, "op7_jaccard_join": JACCARD, "op8_quality_rules": rules(), "op9_source_mixing": MIXING, "op10_repeat_removal": REPEATS}
