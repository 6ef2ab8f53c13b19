"""SQL for results that SQL can express, and queries for the parts of other results that it can."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from . import mixing, quality, secrets, urls
from .common import LOWER, UPPER, table

WORDS = r"regexp_extract_all(coalesce(text, ''), '[^\x20\x09-\x0D]+')"
WORDS_LOWER = rf"regexp_extract_all(translate(coalesce(text, ''), '{UPPER}', '{LOWER}'), '[^\x20\x09-\x0D]+')"


def _reach(ids: str, key: str) -> str:
    """CTEs both, reach and comp (id, component_id) over links (a, b)."""
    return f"""both_ways AS (SELECT a, b FROM links UNION ALL SELECT b, a FROM links),
reach(id, c) AS (SELECT {key}, {key} FROM {ids} UNION SELECT r.id, l.b FROM reach r JOIN both_ways l ON l.a = r.c),
comp AS (SELECT id, min(c) component_id FROM reach GROUP BY 1)"""


OP1 = f"""WITH RECURSIVE v AS (SELECT vec_id, embedding::DOUBLE[] e FROM embeddings
  WHERE embedding IS NOT NULL AND len(list_filter(embedding, lambda c: c IS NULL OR isnan(c) OR isinf(c))) = 0 AND len(list_filter(embedding, lambda c: c <> 0)) > 0),
links AS (SELECT a.vec_id a, b.vec_id b FROM v a JOIN v b ON a.vec_id < b.vec_id AND len(a.e) = len(b.e) WHERE list_cosine_similarity(a.e, b.e) >= 0.9),
{_reach('embeddings', 'vec_id')},
n AS (SELECT a id, count(*) n FROM both_ways GROUP BY 1)
SELECT vec_id, coalesce(n, 0)::BIGINT n_links, component_id, vec_id = component_id kept FROM embeddings JOIN comp ON comp.id = vec_id LEFT JOIN n ON n.id = vec_id"""

OP3 = f"""WITH RECURSIVE d AS (SELECT doc_id, {WORDS_LOWER} w FROM documents),
g AS (SELECT doc_id, CASE WHEN len(w) >= 3 THEN list_distinct(list_transform(range(1, len(w) - 1), lambda i: array_to_string(w[i : i + 2], ' '))) WHEN len(w) > 0 THEN [array_to_string(w, ' ')] ELSE [] END g FROM d),
s AS (SELECT doc_id, hash(unnest(g)) s FROM g),
p AS (SELECT a.doc_id a, b.doc_id b, count(*) c FROM s a JOIN s b ON a.s = b.s AND a.doc_id < b.doc_id GROUP BY 1, 2),
links AS (SELECT a, b FROM p JOIN g x ON x.doc_id = a JOIN g y ON y.doc_id = b WHERE 100 * c >= 85 * (len(x.g) + len(y.g) - c)),
{_reach('documents', 'doc_id')}
SELECT doc_id, len(g)::BIGINT n_shingles, component_id, doc_id = component_id kept FROM g JOIN comp ON comp.id = doc_id"""

OP4 = f"""WITH d AS (SELECT doc_id, {WORDS} w FROM documents),
i AS (SELECT doc_id, w, unnest(range(1, len(w) - 48)) AS pos FROM d WHERE len(w) >= 50),
x AS (SELECT doc_id, pos, md5(array_to_string(w[pos : pos + 49], ' ')) h FROM i),
late AS (SELECT doc_id, pos FROM (SELECT *, min(doc_id) OVER (PARTITION BY h) low FROM x) WHERE low < doc_id),
gone AS (SELECT DISTINCT doc_id, unnest(range(pos, pos + 50)) AS pos FROM late),
word AS (SELECT doc_id, unnest(w) word, unnest(range(1, len(w) + 1)) AS pos FROM d),
kept AS (SELECT doc_id, string_agg(word, ' ' ORDER BY pos) t, count(*) n FROM word ANTI JOIN gone USING (doc_id, pos) GROUP BY 1)
SELECT doc_id, len(w)::BIGINT n_words, (len(w) - coalesce(n, 0))::BIGINT n_removed, sha256(coalesce(t, '')) kept_sha256 FROM d LEFT JOIN kept USING (doc_id)"""


def llm_op2_targets(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Sizes and targets of op2 alone: what of it no hash decides."""
    return mixing.op2_mix_sources(spark, sf_dir).select("doc_id", "size", "source_size", F.round("target", 3).alias("target"))


def llm_op7_base(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Counts of the fixed patterns of op7 alone."""
    docs = table(spark, sf_dir, "documents")
    return secrets.scan(docs, secrets.Formats({}, [])).select("doc_id", "n_assign", "n_access", "n_hex")


def llm_op8_rules(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Hosts, paths and fixed rules of op8 alone."""
    host, path = urls.parse(F.col("url"))
    d = table(spark, sf_dir, "pages").select("page_id", host.alias("host"), path.alias("path"))
    fixed = urls.fixed_rule(F.col("host"), F.col("path"))
    return d.select("page_id", "host", "path", fixed["rule"].alias("rule"), fixed["verdict"].alias("verdict"))


def llm_op9_base(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Features and base rules of op9 alone."""
    return quality.op9_quality_votes(spark, sf_dir).select("doc_id", "n_words", "word_chars", "n_symbols", "n_dup_lines", "n_repeat_words", "base_failed")


def _targets(rounds: int = 8) -> str:
    """Water-filling unrolled; rounds: as many as sources, at most, are needed."""
    ctes = [
        f"d AS (SELECT doc_id, source, len({WORDS}) size FROM documents)",
        "s0 AS (SELECT source, sum(size)::DOUBLE cap2, (ARRAY[3.0, 1.0, 2.0])[((row_number() OVER (ORDER BY source NULLS LAST) - 1) % 3 + 1)::INT]::DOUBLE wt, NULL::DOUBLE target FROM d GROUP BY 1)",
    ]
    for k in range(rounds):
        level = f"((SELECT 1.5 * sum(cap2) - coalesce(sum(target), 0) FROM s{k}) / (SELECT sum(wt) FROM s{k} WHERE target IS NULL))"
        ctes.append(f"s{k + 1} AS (SELECT source, cap2, wt, CASE WHEN target IS NULL AND wt * {level} >= 2 * cap2 THEN 2 * cap2 ELSE target END target FROM s{k})")
    level = f"((SELECT 1.5 * sum(cap2) - coalesce(sum(target), 0) FROM s{rounds}) / (SELECT sum(wt) FROM s{rounds} WHERE target IS NULL))"
    return f"WITH {', '.join(ctes)} SELECT doc_id, size::BIGINT size, cap2::BIGINT source_size, round(coalesce(target, wt * {level}), 3) target FROM d JOIN s{rounds} s ON s.source IS NOT DISTINCT FROM d.source"


_RULES = [(h, p, v) for h, p, v in urls.RULES]
_FITS = " UNION ALL ".join(f"SELECT page_id, {len(h) + len(p)} size, '{h}{p}' AS rule, '{v}' verdict FROM u WHERE (host = '{h}' OR ends_with(host, '.{h}')) AND starts_with(path, '{p}')" for h, p, v in _RULES)

QUERIES = {f.__name__: f for f in (llm_op2_targets, llm_op7_base, llm_op8_rules, llm_op9_base)}
SQL = {
    "op1_embedding_codes": OP1,
    "op3_minhash": OP3,
    "op4_recompression": OP4,
    "llm_op2_targets": _targets(),
    "llm_op7_base": r"""SELECT doc_id, len(list_filter(regexp_extract_all(coalesce(text, ''), '(?i)(password|passwd|secret|token|api_?key)["'']?\x20*[:=]\x20*["'']?([A-Za-z0-9+/_.=-]+)', 2), lambda m: length(m) >= 8))::BIGINT n_assign,
  len(list_filter(regexp_extract_all(coalesce(text, ''), 'AKIA[A-Z0-9]+'), lambda m: length(m) >= 16))::BIGINT n_access, len(list_filter(regexp_extract_all(coalesce(text, ''), '[0-9a-f]+'), lambda m: length(m) >= 32))::BIGINT n_hex FROM documents""",
    "llm_op8_rules": rf"""WITH r AS (SELECT page_id, CASE WHEN contains(url, '://') THEN substr(url, instr(url, '://') + 3) ELSE '' END rest FROM pages),
h AS (SELECT page_id, rest, regexp_extract(rest, '^[^/?#]*') host0 FROM r),
u AS (SELECT page_id, translate(host0, '{UPPER}', '{LOWER}') host, regexp_extract(substr(rest, length(host0) + 1), '^[^?#]*') AS path FROM h),
f AS ({_FITS}), best AS (SELECT page_id, arg_max(rule, size) AS rule, arg_max(verdict, size) verdict FROM f GROUP BY 1)
SELECT u.page_id, host, path, rule, verdict FROM u LEFT JOIN best USING (page_id)""",
    "llm_op9_base": rf"""WITH d AS (SELECT doc_id, coalesce(text, '') t, {WORDS} w FROM documents),
i AS (SELECT doc_id, w, unnest(range(1, len(w) - 1)) AS pos FROM d WHERE len(w) >= 3),
x AS (SELECT doc_id, pos, count(*) OVER (PARTITION BY doc_id, array_to_string(w[pos : pos + 2], ' ')) k FROM i),
rep AS (SELECT doc_id, count(DISTINCT p) n FROM (SELECT doc_id, unnest(range(pos, pos + 3)) p FROM x WHERE k >= 2) GROUP BY 1),
ln AS (SELECT doc_id, sum(k - 1) n FROM (SELECT doc_id, l, count(*) k FROM (SELECT doc_id, unnest(string_split(t, chr(10))) l FROM d) WHERE regexp_matches(l, '[^\x20\x09-\x0D]') GROUP BY 1, 2) GROUP BY 1),
f AS (SELECT doc_id, len(w)::BIGINT n_words, coalesce(list_sum(list_transform(w, lambda s: length(s))), 0)::BIGINT word_chars, len(regexp_extract_all(t, '[#*$%&|<>]'))::BIGINT n_symbols, coalesce(ln.n, 0)::BIGINT n_dup_lines, coalesce(rep.n, 0)::BIGINT n_repeat_words FROM d LEFT JOIN ln USING (doc_id) LEFT JOIN rep USING (doc_id))
SELECT *, n_words < 50 OR 100 * n_repeat_words > 50 * n_words base_failed FROM f""",
}
