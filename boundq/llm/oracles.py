"""DuckDB SQL for operators whose results SQL can express in reasonable time on the small tables."""

from __future__ import annotations

_LOW = "translate({t}, 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz')"
_WORD = r"'[^\x00-\x2F\x3A-\x60\x7B-\x7F]+'"
_NON_SPACE = r"'[^\x20\x09-\x0D]+'"


def _words(table: str, key: str, pattern: str, lower: bool) -> str:
    text = _LOW.format(t="coalesce(text, '')") if lower else "coalesce(text, '')"
    return f"SELECT {key}, regexp_extract_all({text}, {pattern}) AS w FROM {table}"


#: Windows of items against windows of documents, each as one text; hit words are counted once.
OP4 = f"""
WITH d AS ({_words("documents", "doc_id", _WORD, True)}), i AS ({_words("benchmark", "item_id", _WORD, True)}),
m AS (SELECT item_id, w, CAST(least(10, len(w)) AS INT) AS size FROM i WHERE len(w) > 0),
g AS (SELECT DISTINCT item_id, size, array_to_string(w[k : k + size - 1], ' ') AS gram FROM m, range(1, 100000) r(k) WHERE k <= len(w) - size + 1),
sizes AS (SELECT DISTINCT size FROM m),
p AS (SELECT doc_id, size, unnest(range(1, len(w) - size + 2)) AS k FROM d, sizes WHERE len(w) >= size),
x AS (SELECT p.doc_id, p.size, p.k, array_to_string(d.w[p.k : p.k + p.size - 1], ' ') AS gram FROM p JOIN d USING (doc_id)),
hits AS (SELECT x.doc_id, x.k, x.size, g.item_id FROM x JOIN g ON x.size = g.size AND x.gram = g.gram),
covered AS (SELECT doc_id, count(DISTINCT pos) AS n_hit FROM (SELECT doc_id, unnest(range(k, k + size)) AS pos FROM hits) GROUP BY doc_id),
items AS (SELECT doc_id, list_sort(list(DISTINCT item_id::VARCHAR)) AS ids FROM hits GROUP BY doc_id)
SELECT d.doc_id, len(d.w)::BIGINT AS n_words, coalesce(c.n_hit, 0)::BIGINT AS n_hit, coalesce(len(t.ids), 0)::BIGINT AS n_items,
  sha256(coalesce(array_to_string(t.ids, ','), '')) AS items_sha256, coalesce(c.n_hit, 0) > 0 AS contaminated
FROM d LEFT JOIN covered c USING (doc_id) LEFT JOIN items t USING (doc_id)
"""

#: All pairs that share a shingle, by counts of shared ones; smallest ids spread along links.
OP8 = f"""
WITH RECURSIVE d AS ({_words("documents", "doc_id", _NON_SPACE, True)}),
s AS (SELECT DISTINCT doc_id, hash(array_to_string(w[k : k + 3], ' ')) AS h FROM (SELECT doc_id, w, unnest(range(1, len(w) - 2)) AS k FROM d WHERE len(w) >= 4)
      UNION SELECT doc_id, hash(array_to_string(w, ' ')) FROM d WHERE len(w) BETWEEN 1 AND 3),
n AS MATERIALIZED (SELECT doc_id, count(*) AS n FROM s GROUP BY doc_id),
c AS MATERIALIZED (SELECT a.doc_id AS a, b.doc_id AS b, count(*) AS common FROM s a JOIN s b ON a.h = b.h AND a.doc_id <> b.doc_id GROUP BY 1, 2),
l AS MATERIALIZED (SELECT a, b FROM c JOIN n x ON c.a = x.doc_id JOIN n y ON c.b = y.doc_id WHERE 100 * common >= 80 * (x.n + y.n - common)),
r(a, b) AS (SELECT a, b FROM l UNION SELECT r.a, l.b FROM r JOIN l ON r.b = l.a)
SELECT d.doc_id, coalesce(n.n, 0)::BIGINT AS n_shingles, least(d.doc_id, coalesce(m.low, d.doc_id)) AS component_id, d.doc_id <= coalesce(m.low, d.doc_id) AS kept
FROM d LEFT JOIN n USING (doc_id) LEFT JOIN (SELECT a, min(b) AS low FROM r GROUP BY a) m ON m.a = d.doc_id
"""

#: Every window of 50 words as one text, and the smallest id that has it.
OP9 = f"""
WITH d AS ({_words("documents", "doc_id", _NON_SPACE, False)}),
x AS (SELECT doc_id, k, md5(array_to_string(w[k : k + 49], ' ')) AS g FROM (SELECT doc_id, w, unnest(range(1, len(w) - 48)) AS k FROM d WHERE len(w) >= 50)),
f AS (SELECT g, min(doc_id) AS first FROM x GROUP BY g),
gone AS (SELECT DISTINCT doc_id, unnest(range(k, k + 50)) AS pos FROM x JOIN f USING (g) WHERE x.doc_id > f.first),
removed AS (SELECT doc_id, count(*) AS n FROM gone GROUP BY doc_id),
kept AS (SELECT e.doc_id, string_agg(e.word, ' ' ORDER BY e.pos) AS t FROM (SELECT doc_id, unnest(w) AS word, unnest(range(1, len(w) + 1)) AS pos FROM d) e ANTI JOIN gone USING (doc_id, pos) GROUP BY e.doc_id)
SELECT d.doc_id, len(d.w)::BIGINT AS n_words, coalesce(r.n, 0)::BIGINT AS n_removed, sha256(coalesce(k.t, '')) AS kept_sha256
FROM d LEFT JOIN removed r USING (doc_id) LEFT JOIN kept k USING (doc_id)
"""


def license_sql() -> str:
    """Proposals of the rare-word index, the words that stand in place, and verified key phrases."""
    from .licenses import TEMPLATES, parse_templates

    found = parse_templates(TEMPLATES)
    rows = ", ".join(f"({k}, '{t['label']}', {str(t['base']).lower()}, '{w}', {j}, {str(t['key_at'] <= j < t['key_at'] + len(t['key'])).lower()})" for k, t in enumerate(found) for j, w in enumerate(t["words"]))
    return f"""
WITH t(tid, label, base, word, j, in_key) AS (VALUES {rows}),
d AS ({_words("documents", "doc_id", _WORD, True)}),
e AS MATERIALIZED (SELECT doc_id, pos, word FROM (SELECT doc_id, unnest(w) AS word, unnest(range(0, len(w))) AS pos FROM d) WHERE word IN (SELECT word FROM t)),
f AS (SELECT v.word, ln(((SELECT count(*) FROM d) + 1) / (count(DISTINCT e.doc_id) + 1)) + 1e-9 AS idf FROM (SELECT DISTINCT word FROM t) v LEFT JOIN e ON e.word = v.word GROUP BY v.word),
ti AS MATERIALIZED (SELECT t.*, f.idf, sum(f.idf) OVER (PARTITION BY tid) AS total, count(*) FILTER (WHERE in_key) OVER (PARTITION BY tid) AS key_size FROM t JOIN f USING (word)),
ix AS (SELECT tid, word, j FROM ti WHERE in_key QUALIFY row_number() OVER (PARTITION BY tid ORDER BY idf DESC, j) <= 2),
p AS (SELECT DISTINCT e.doc_id, ix.tid, e.pos - ix.j AS s FROM e JOIN ix USING (word)),
h AS (SELECT p.doc_id, p.tid, p.s, any_value(ti.label) AS label, any_value(ti.base) AS base, least(1.0, round(sum(ti.idf / ti.total), 9)) AS share, count(*) FILTER (WHERE ti.in_key) = any_value(ti.key_size) AS ok
      FROM p JOIN ti ON ti.tid = p.tid JOIN e ON e.doc_id = p.doc_id AND e.pos = p.s + ti.j AND e.word = ti.word GROUP BY 1, 2, 3),
g AS (SELECT doc_id, count(*) FILTER (WHERE ok AND base) AS n_base, min(s) FILTER (WHERE ok AND base) AS first_word, max(s) FILTER (WHERE ok AND base) AS last_word,
      array_to_string(list_sort(list(DISTINCT label) FILTER (WHERE ok AND base)), ',') AS base_labels, array_to_string(list_sort(list(DISTINCT label) FILTER (WHERE ok)), ',') AS labels, max(share) AS score FROM h GROUP BY doc_id)
SELECT d.doc_id, len(d.w)::BIGINT AS n_words, coalesce(n_base, 0)::BIGINT AS n_base, first_word::BIGINT AS first_word, last_word::BIGINT AS last_word, coalesce(base_labels, '') AS base_labels, coalesce(labels, '') AS labels, coalesce(score, 0.0)::DOUBLE AS score
FROM d LEFT JOIN g USING (doc_id)
"""
