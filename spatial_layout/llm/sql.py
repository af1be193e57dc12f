"""DuckDB twins of the corpus queries that SQL can express on the given tables."""

from .license_scan import PHRASES, RARE, SHARE, TEMPLATES

#: Words as the joins take them: A-Z lower-cased, separated by white space.
WORDS = r"""list_filter(string_split_regex(translate(coalesce(text, ''), 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz'), '[\x20\x09-\x0D]+'), lambda w: w <> '')"""


def shingles(k: int) -> str:
    return f"CASE WHEN len(w) = 0 THEN [] WHEN len(w) < {k} THEN [array_to_string(w, ' ')] ELSE list_distinct(list_transform(range(1, len(w) - {k - 2}), lambda i: array_to_string(w[i:i + {k - 1}], ' '))) END"


COMPONENTS = """
  reach(a, b) AS (SELECT a, b FROM link UNION SELECT r.a, l.b FROM reach r JOIN link l ON r.b = l.a)
"""

OP1 = f"""
WITH RECURSIVE words AS (SELECT doc_id, {WORDS} AS w FROM documents),
  sets AS MATERIALIZED (SELECT doc_id, {shingles(4)} AS s FROM words),
  one AS MATERIALIZED (SELECT s, min(doc_id) AS rep, len(s) AS n FROM sets WHERE len(s) > 0 GROUP BY s),
  token AS MATERIALIZED (SELECT rep, n, unnest(s) AS t FROM one),
  link AS MATERIALIZED (
    SELECT x.rep AS a, y.rep AS b FROM token x JOIN token y ON x.t = y.t AND x.rep <> y.rep
      AND 100 * x.n >= 85 * y.n AND 100 * y.n >= 85 * x.n
    GROUP BY x.rep, y.rep, x.n, y.n HAVING 100 * count(*) >= 85 * (x.n + y.n - count(*))),
  {COMPONENTS},
  low AS (SELECT a, min(b) AS b FROM reach GROUP BY a)
SELECT s.doc_id, CAST(len(s.s) AS BIGINT) AS n_shingles,
  coalesce(least(o.rep, low.b), s.doc_id) AS component_id
FROM sets s LEFT JOIN one o ON s.s = o.s LEFT JOIN low ON low.a = o.rep
"""

OP2 = f"""
WITH RECURSIVE vectors AS MATERIALIZED (
    SELECT vec_id, list_transform(embedding, lambda x: CAST(x AS DOUBLE)) AS v FROM embeddings),
  link AS MATERIALIZED (
    SELECT x.vec_id AS a, y.vec_id AS b FROM vectors x JOIN vectors y ON x.vec_id <> y.vec_id
    WHERE list_cosine_similarity(x.v, y.v) >= 0.9),
  {COMPONENTS}
SELECT v.vec_id, (SELECT count(*) FROM link WHERE a = v.vec_id) AS n_links,
  coalesce(least(v.vec_id, (SELECT min(b) FROM reach WHERE a = v.vec_id)), v.vec_id) AS component_id,
  coalesce((SELECT min(b) FROM reach WHERE a = v.vec_id) >= v.vec_id, true) AS kept
FROM vectors v
"""

OP4 = """
WITH p AS (SELECT page_id, CAST(strlen(coalesce(html, '')) AS BIGINT) AS payload_bytes, sha1(coalesce(html, '')) AS payload_digest FROM pages),
  q AS (SELECT *, CASE WHEN payload_bytes >= 1000 THEN max(page_id) OVER (PARTITION BY payload_digest) ELSE page_id END AS keeper FROM p)
SELECT page_id, payload_bytes, payload_digest,
  CASE WHEN keeper = page_id THEN 'response' ELSE 'revisit' END AS record_type,
  CASE WHEN keeper = page_id THEN NULL ELSE keeper END AS refers_to
FROM q
"""

OP8 = f"""
WITH dw AS (SELECT doc_id, {WORDS} AS w FROM documents), iw AS (SELECT item_id, {WORDS} AS w FROM benchmark WHERE text IS NOT NULL),
  d AS MATERIALIZED (SELECT doc_id, unnest({shingles(5)}) AS t FROM dw),
  i AS MATERIALIZED (SELECT item_id, len({shingles(5)}) AS n, unnest({shingles(5)}) AS t FROM iw)
SELECT doc_id, item_id, CAST(n AS BIGINT) AS n_item_shingles, count(*) AS n_shared
FROM d JOIN i ON d.t = i.t GROUP BY doc_id, item_id, n HAVING 100 * count(*) >= 80 * n
"""

OP7 = """
WITH h AS MATERIALIZED (SELECT doc_id, hex(encode(coalesce(text, ''))) AS h FROM documents),
  w AS (SELECT doc_id, i, substr(h, 2 * i + 1, 100) AS s FROM (SELECT doc_id, h, unnest(range(0, len(h) // 2 - 49)) AS i FROM h WHERE len(h) >= 100)),
  f AS (SELECT s, min(doc_id) AS first_id FROM w GROUP BY s),
  d AS (SELECT doc_id, i FROM w JOIN f USING (s) WHERE first_id < doc_id),
  g AS (SELECT doc_id, i, sum(opens) OVER (PARTITION BY doc_id ORDER BY i) AS run FROM (SELECT *, CASE WHEN lag(i) OVER (PARTITION BY doc_id ORDER BY i) + 50 >= i THEN 0 ELSE 1 END AS opens FROM d)),
  r AS (SELECT doc_id, run, min(i) AS a, max(i) + 50 AS b FROM g GROUP BY doc_id, run),
  k AS (SELECT doc_id, a, b, coalesce(lag(b) OVER (PARTITION BY doc_id ORDER BY a), 0) AS before FROM r),
  c AS (SELECT doc_id, sum(b - a) AS n_removed, count(*) AS n_spans, max(b) AS last_end, string_agg(substr(h, 2 * before + 1, 2 * (a - before)), '' ORDER BY a) AS kept FROM k JOIN h USING (doc_id) GROUP BY doc_id)
SELECT doc_id, CAST(len(h) // 2 AS BIGINT) AS n_bytes, CAST(coalesce(n_removed, 0) AS BIGINT) AS n_removed, coalesce(n_spans, 0) AS n_spans,
  sha256(unhex(coalesce(kept || substr(h, 2 * last_end + 1), h))) AS kept_sha256
FROM h LEFT JOIN c USING (doc_id)
"""


def op10() -> str:
    """The licence scan: base places, then votes of rare template words on the relative position."""
    words = r"list_filter(string_split_regex(translate(coalesce(text, ''), 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz'), '[\x00-\x2F\x3A-\x60\x7B-\x7F]+'), lambda x: x <> '')"
    quote = lambda s: "'" + s + "'"
    at = []
    for phrase, label in PHRASES.items():
        parts = phrase.split()
        test = " AND ".join(f"w[i + {j + 1}] = {quote(p)}" for j, p in enumerate(parts))
        at.append(f"SELECT doc_id, i, {quote(label)} AS label FROM (SELECT doc_id, w, unnest(range(0, len(w) - {len(parts) - 1})) AS i FROM d WHERE contains(j, {quote(' ' + phrase + ' ')})) WHERE {test}")
    templates = ", ".join(f"({i}, {quote(label)}, {quote(' ' + key + ' ')}, string_split({quote(text)}, ' '))" for i, (label, key, text) in enumerate(TEMPLATES))
    return f"""
WITH d AS MATERIALIZED (SELECT doc_id, w, ' ' || array_to_string(w, ' ') || ' ' AS j FROM (SELECT doc_id, {words} AS w FROM documents)),
  p AS ({' UNION ALL '.join(at)}),
  b AS (SELECT doc_id, count(*) AS n_base, min(i) AS first_word, max(i) AS last_word, string_agg(DISTINCT label, ',' ORDER BY label) AS base_labels FROM p GROUP BY doc_id),
  t(template, label, k, tw) AS (VALUES {templates}),
  tw AS (SELECT template, label, k, tw[place + 1] AS word, place FROM (SELECT *, unnest(range(0, len(tw))) AS place FROM t)),
  df AS (SELECT word, count(DISTINCT doc_id) AS n FROM (SELECT doc_id, unnest(list_distinct(w)) AS word FROM d) WHERE word IN (SELECT word FROM tw) GROUP BY word),
  idf AS (SELECT word, ln(((SELECT count(*) FROM d) + 1) / (coalesce(n, 0) + 1)) + 1e-6 AS idf FROM (SELECT DISTINCT word FROM tw) LEFT JOIN df USING (word)),
  rare AS (SELECT template, word FROM (SELECT DISTINCT template, word FROM tw) JOIN idf USING (word) QUALIFY row_number() OVER (PARTITION BY template ORDER BY idf DESC, word) <= {RARE}),
  post AS (SELECT template, label, k, word, place, idf FROM tw JOIN rare USING (template, word) JOIN idf USING (word)),
  whole AS (SELECT template, sum(idf) AS total FROM post GROUP BY template),
  pos AS (SELECT doc_id, j, w[i + 1] AS word, i FROM (SELECT doc_id, j, w, unnest(range(0, len(w))) AS i FROM d WHERE {' OR '.join(f"contains(j, {quote(' ' + key + ' ')})" for _, key, _ in TEMPLATES)}) WHERE w[i + 1] IN (SELECT word FROM rare)),
  vote AS (SELECT doc_id, template, label, i - place AS shift, sum(idf) AS weight FROM pos JOIN post USING (word) WHERE contains(j, k) GROUP BY ALL),
  m AS (SELECT doc_id, label, round(max(weight / total), 6) AS share FROM vote JOIN whole USING (template) GROUP BY doc_id, label, template HAVING round(max(weight / total), 6) >= {SHARE}),
  every AS (SELECT doc_id, string_agg(DISTINCT label, ',' ORDER BY label) AS labels FROM (SELECT doc_id, label FROM p UNION ALL SELECT doc_id, label FROM m) GROUP BY doc_id)
SELECT doc_id, len(w) AS n_words, coalesce(n_base, 0) AS n_base, first_word, last_word, coalesce(base_labels, '') AS base_labels, coalesce(labels, '') AS labels,
  CAST(CASE WHEN n_base > 0 THEN 1 ELSE least(coalesce((SELECT max(share) FROM m WHERE m.doc_id = d.doc_id), 0), 1) END AS DOUBLE) AS score
FROM d LEFT JOIN b USING (doc_id) LEFT JOIN every USING (doc_id)
"""


ORACLE_SQL = {
    "op1_ngram_join": OP1,
    "op2_embedding_near_dedup": OP2,
    "op4_warc": OP4,
    "op7_suffix_array_dedup": OP7,
    "op8_decontamination": OP8,
    "op10_license_scan": op10(),
}
