"""DuckDB SQL that rebuilds the non-iterative queries from the given tables."""

from __future__ import annotations


def _case(values: tuple[str, ...]) -> str:
    return "CASE place " + " ".join(f"WHEN {k} THEN '{v}'" for k, v in enumerate(values)) + " END"


def w1(parse_kind: str = "gold", arg_kind: str = "gold", name: str = "w1") -> str:
    """The planted instances as a chain of common table expressions ending in `name`."""
    from rolegraph.prep.planted import PREPOSITIONS, RELATIONS

    kept = "slot <= 6" if arg_kind == "gold" else "(slot > 6 OR (l_partkey + 13 * l_suppkey) % 12 <> 0)"
    noise = "WHEN (3 * l_partkey + 11 * l_suppkey) % 20 < 3 THEN 6 + l_partkey % 3" if parse_kind == "auto" else ""
    return f"""
{name}_s AS (
  SELECT *, row_number() OVER (PARTITION BY l_orderkey ORDER BY l_linenumber, l_partkey, l_suppkey, l_extendedprice, l_quantity, l_shipdate) AS slot FROM lineitem),
{name}_j AS (
  SELECT *, o_custkey % 50 AS v, CASE WHEN slot <= 6 THEN slot - 1 ELSE 0 END AS role
  FROM {name}_s JOIN orders ON l_orderkey = o_orderkey JOIN part ON l_partkey = p_partkey WHERE {kept}),
{name}_p AS (
  SELECT *, CASE {noise} WHEN (7 * l_partkey + l_suppkey) % 10 = 0 THEN 6 + l_suppkey % 3
    WHEN o_orderstatus <> 'P' AND v % 3 = 0 AND o_orderpriority = '5-LOW' THEN CASE role WHEN 0 THEN 2 WHEN 1 THEN 0 ELSE role END
    WHEN o_orderstatus = 'P' THEN CASE role WHEN 0 THEN 9 WHEN 1 THEN 0 ELSE role END ELSE role END AS place FROM {name}_j),
{name} AS (
  SELECT l_orderkey || '-' || slot AS instance_id, CAST(v AS VARCHAR) AS verb, l_orderkey AS frame_id,
    'h' || ((6 * role + (p_size * p_size) % 13) % 36) AS head,
    CASE WHEN CAST(floor(l_quantity) AS BIGINT) % 20 = 0 THEN 'CD' WHEN role IN (3, 4) THEN 'NNP' ELSE 'NN' END AS pos,
    CASE WHEN o_orderstatus = 'P' THEN 'passive' ELSE 'active' END AS voice,
    CASE WHEN place = 0 THEN 'left' ELSE 'right' END AS side,
    {_case(RELATIONS)} AS rel, {_case(PREPOSITIONS)} AS prep,
    CASE WHEN slot <= 6 THEN 'A' || (slot - 1) ELSE 'NONE' END AS gold
  FROM {name}_p)"""


W1 = w1()
KEYED = W1 + ", keyed AS (SELECT *, voice || '|' || side || '|' || rel || '|' || prep AS cluster FROM w1)"
TWO = W1 + ", keyed AS (SELECT *, rel || '|' || prep AS cluster FROM w1)"
HIST = (
    KEYED
    + """,
sizes AS (SELECT verb, cluster, count(*) AS size FROM keyed GROUP BY ALL),
hist AS (SELECT verb, cluster, 'lex' AS layer, head AS value, count(*) AS n FROM keyed GROUP BY ALL
         UNION ALL SELECT verb, cluster, 'pos', pos, count(*) FROM keyed GROUP BY ALL)"""
)
SIGNED = (
    HIST
    + """,
fc AS (SELECT verb, frame_id, cluster, count(*) AS n FROM keyed GROUP BY ALL),
fs AS (SELECT verb, frame_id, string_agg(cluster || ':' || n, ',' ORDER BY cluster) AS signature FROM fc GROUP BY ALL),
sigs AS (SELECT verb, signature, count(*) AS frames FROM fs GROUP BY ALL)"""
)


def pair(layer: str, how: str, name: str = "pairs") -> str:
    """Scores of pairs k < l of one layer, unrounded."""
    if layer == "frame":
        source = "SELECT x.verb, x.cluster AS k, y.cluster AS l, x.n AS a, y.n AS b FROM fc x JOIN fc y ON x.verb = y.verb AND x.frame_id = y.frame_id AND x.cluster < y.cluster"
        sign = "-1 * "
    else:
        source = f"SELECT x.verb, x.cluster AS k, y.cluster AS l, x.n AS a, y.n AS b FROM hist x JOIN hist y ON x.verb = y.verb AND x.layer = y.layer AND x.value = y.value AND x.cluster < y.cluster WHERE x.layer = '{layer}'"
        sign = ""
    norm = "sizes"
    if how == "cosine" and layer != "frame":
        norm = f"(SELECT verb, cluster, sum(n * n) AS size FROM hist WHERE layer = '{layer}' GROUP BY ALL)"
    value = {
        "avgmax": "sum(a + b) / CAST(any_value(zk.size + zl.size) AS DOUBLE)",
        "density": "sum(a * b) / CAST(any_value(zk.size * zl.size) AS DOUBLE)",
        "matching": "2 * sum(least(a, b)) / CAST(any_value(zk.size + zl.size) AS DOUBLE)",
        "cosine": "sum(a * b) / sqrt(CAST(any_value(zk.size) AS DOUBLE) * CAST(any_value(zl.size) AS DOUBLE))",
    }["avgmax" if layer == "frame" and how == "cosine" else how]
    return f"""{name} AS (
  SELECT p.verb, p.k, p.l, {sign}{value} AS score FROM ({source}) p
  JOIN {norm} zk ON zk.verb = p.verb AND zk.cluster = p.k JOIN {norm} zl ON zl.verb = p.verb AND zl.cluster = p.l GROUP BY p.verb, p.k, p.l)"""


def measure(keys: str = "") -> str:
    """n, pu, co, f1 of an assignment table `a` (verb, cluster, gold and the keys)."""
    k = keys + ", " if keys else ""
    by = f"GROUP BY {keys}" if keys else ""
    join = " AND ".join(f"pu.{x.strip()} = co.{x.strip()}" for x in keys.split(",") if x.strip()) or "TRUE"
    out = "".join(f"pu.{x.strip()}, " for x in keys.split(",") if x.strip())
    inner = keys if "verb" in keys.split(", ") else (k + "verb").rstrip(", ")
    return f"""t AS (SELECT {inner}, cluster, COALESCE(gold, 'NONE') AS gold, count(*) AS n FROM a GROUP BY ALL),
pc AS (SELECT {inner}, cluster, max(n) AS h, sum(n) AS n FROM t GROUP BY ALL), cc AS (SELECT {inner}, gold, max(n) AS h FROM t GROUP BY ALL),
pu AS (SELECT {k} sum(h) AS h, sum(n) AS n FROM pc {by}), co AS (SELECT {k} sum(h) AS h FROM cc {by}),
m AS (SELECT {out} CAST(pu.n AS BIGINT) AS n, pu.h / CAST(pu.n AS DOUBLE) AS p, co.h / CAST(pu.n AS DOUBLE) AS c FROM pu JOIN co ON {join})
SELECT {(keys + ', ') if keys else ''}n, round(100 * p, 6) AS pu, round(100 * c, 6) AS co, round(100 * (2 * p * c / (p + c)), 6) AS f1 FROM m"""


RANKED = """,
rc AS (SELECT verb, rel, count(*) AS n FROM w1 GROUP BY ALL),
rr AS (SELECT verb, rel, row_number() OVER (PARTITION BY verb ORDER BY n DESC, rel) AS r FROM rc),
base AS (SELECT w1.*, CASE WHEN r < 22 THEN w1.rel ELSE 'default' END AS cluster FROM w1 JOIN rr ON w1.verb = rr.verb AND w1.rel = rr.rel)"""
BASE = W1 + RANKED
LEXICON = "lexicon AS (SELECT CAST(i AS VARCHAR) AS verb, CAST(1 + i % 7 AS INTEGER) AS n_classes, CAST(2 + CAST(i % 3 = 0 AS INTEGER) AS INTEGER) AS n_alternations FROM range(0, 50) r(i))"
ALL_PAIRS = SIGNED + ", " + pair("lex", "cosine", "lx") + ", " + pair("pos", "cosine", "ps") + ", " + pair("frame", "cosine", "fr")
EDGES = (
    ALL_PAIRS
    + """,
half AS (SELECT verb, 'lex' AS layer, k, l, score FROM lx UNION ALL SELECT verb, 'pos', k, l, score FROM ps UNION ALL SELECT verb, 'frame', k, l, score FROM fr),
edges AS (SELECT verb, layer, k AS a, l AS b, score AS w FROM half WHERE score <> 0 UNION ALL SELECT verb, layer, l, k, score FROM half WHERE score <> 0),
ls AS (SELECT e.verb, e.a, e.b AS label, e.layer, e.w AS score FROM edges e JOIN sizes sa ON sa.verb = e.verb AND sa.cluster = e.a
       JOIN sizes sb ON sb.verb = e.verb AND sb.cluster = e.b WHERE sb.size > sa.size)"""
)


def sweeps(seeded: bool = False) -> str:
    """Chain of expressions up to `swept`, the instances with the labels after the fixed sweeps as clusters."""
    from rolegraph.workloads.catalogue import SWEEPS

    out = EDGES + """,
up AS (SELECT e.verb, e.layer, e.a, e.b, e.w FROM edges e JOIN sizes sa ON sa.verb = e.verb AND sa.cluster = e.a JOIN sizes sb ON sb.verb = e.verb AND sb.cluster = e.b WHERE sb.size > sa.size)"""
    if seeded:
        out += """,
gc AS (SELECT verb, cluster, gold, count(*) AS n FROM keyed WHERE gold IN ('A0', 'A1') GROUP BY ALL),
gr AS (SELECT *, row_number() OVER (PARTITION BY verb, gold ORDER BY n DESC, cluster DESC) AS r FROM gc),
sd AS (SELECT verb, cluster AS atom, min(gold) AS said FROM gr WHERE r = 1 GROUP BY ALL),
sf AS (SELECT verb, atom, min(atom) OVER (PARTITION BY verb, said) AS first FROM sd),
lab0 AS (SELECT z.verb, z.cluster AS atom, COALESCE(sf.first, z.cluster) AS label, sf.first IS NOT NULL AS fixed FROM sizes z LEFT JOIN sf ON sf.verb = z.verb AND sf.atom = z.cluster)"""
    else:
        out += ", lab0 AS (SELECT verb, cluster AS atom, cluster AS label, FALSE AS fixed FROM sizes)"
    for k, (beta, gamma) in enumerate(SWEEPS, 1):
        part = lambda x: f"COALESCE(sum(CASE WHEN layer = '{x}' THEN w END), 0)"
        out += f""",
sc{k} AS (SELECT up.verb, up.a, l.label, {part('lex')} AS lex, {part('pos')} AS ps, {part('frame')} AS fr FROM up JOIN lab{k - 1} l ON l.verb = up.verb AND l.atom = up.b GROUP BY ALL),
bs{k} AS (SELECT *, row_number() OVER (PARTITION BY verb, a ORDER BY round(lex, 9) DESC, label) AS r FROM sc{k} WHERE fr >= -0.05 - 1e-12 AND ps >= {beta} - 1e-12 AND lex > {gamma} + 1e-12),
lab{k} AS (SELECT l.verb, l.atom, CASE WHEN l.fixed THEN l.label ELSE COALESCE(b.label, l.label) END AS label, l.fixed FROM lab{k - 1} l LEFT JOIN bs{k} b ON b.verb = l.verb AND b.a = l.atom AND b.r = 1)"""
    return out + f""",
swept AS (SELECT k.* EXCLUDE (cluster), l.label AS cluster FROM keyed k JOIN lab{len(SWEEPS)} l ON l.verb = k.verb AND l.atom = k.cluster)"""


TREES = W1 + """, trees AS (
  SELECT frame_id || '-0-' || string_split(instance_id, '-')[2] AS instance_id, verb, (frame_id * 1000003) % 4611686018427387904 AS frame_id, head, pos, 'active' AS voice, side, rel, prep, gold FROM w1)"""


def steps(low: int) -> str:
    return f"""WITH {ALL_PAIRS}, op AS (SELECT lx.score AS lex, ps.score AS pos FROM lx JOIN ps ON lx.verb = ps.verb AND lx.k = ps.k AND lx.l = ps.l
LEFT JOIN fr ON lx.verb = fr.verb AND lx.k = fr.k AND lx.l = fr.l WHERE COALESCE(fr.score, 0) >= -0.05 - 1e-12),
g AS (SELECT i AS gamma_level, pow(0.9, i) AS gamma FROM range(0, 36) r(i)), b AS (SELECT i AS beta_steps FROM range({low + 1}, 41) r(i))
SELECT CAST(gamma_level * {40 - low} + 40 - beta_steps AS INTEGER) AS step, CAST(gamma_level AS INTEGER) AS gamma_level, CAST(beta_steps AS INTEGER) AS beta_steps,
       round(beta_steps * CAST(0.025 AS DOUBLE), 6) AS beta, round(gamma, 6) AS gamma,
       (SELECT count(*) FROM op WHERE op.lex > g.gamma + 1e-12 AND op.pos >= beta_steps * CAST(0.025 AS DOUBLE) - 1e-12) AS pairs FROM g, b"""


def role_report(ratio: str, chain: str = BASE, table: str = "base") -> str:
    return f"""WITH {chain},
t AS (SELECT verb, cluster, gold, count(*) AS n FROM {table} GROUP BY ALL),
mj AS (SELECT *, sum(n) OVER (PARTITION BY verb, cluster) AS total, row_number() OVER (PARTITION BY verb, cluster ORDER BY n DESC, gold) AS r FROM t),
pu AS (SELECT gold, {ratio} AS p FROM mj WHERE r = 1 GROUP BY gold),
cr AS (SELECT verb, gold, max(n) AS h, sum(n) AS n FROM t GROUP BY ALL),
co AS (SELECT gold, CAST(sum(n) AS BIGINT) AS n, sum(h) / CAST(sum(n) AS DOUBLE) AS c FROM cr GROUP BY gold),
m AS (SELECT co.gold, co.n, COALESCE(p, 0) AS p, c FROM co LEFT JOIN pu ON pu.gold = co.gold)
SELECT gold, n, round(100 * p, 6) AS pu, round(100 * c, 6) AS co, round(100 * COALESCE(2 * p * c / NULLIF(p + c, 0), 0), 6) AS f1 FROM m"""


def oracles() -> dict[str, str]:
    two = "SELECT verb, cluster, count(*) AS n FROM keyed GROUP BY ALL"
    o = {
        "w1_instances": f"WITH {W1} SELECT * FROM w1",
        "w1_auto_instances": f"WITH {w1('auto', 'auto')} SELECT * FROM w1",
        "w1_keys_4cue": f"WITH {KEYED} {two}",
        "w1_keys_2cue": f"WITH {TWO} {two}",
        "verb_lexicon": """WITH o AS (SELECT o_custkey % 50 AS v, CASE WHEN o_orderstatus = 'P' THEN 'passive' WHEN o_custkey % 50 % 3 = 0 AND o_orderpriority = '5-LOW' THEN 'swapped' ELSE 'planted' END AS way FROM orders WHERE o_custkey IS NOT NULL)
SELECT CAST(v AS VARCHAR) AS verb, CAST(1 + v % 7 AS INTEGER) AS n_classes, CAST(count(DISTINCT way) AS INTEGER) AS n_alternations, count(*) AS frames FROM o GROUP BY v""",
        "hist_lex": f"WITH {HIST} SELECT verb, cluster, value, n FROM hist WHERE layer = 'lex'",
        "hist_pos": f"WITH {HIST} SELECT verb, cluster, value, n FROM hist WHERE layer = 'pos'",
        "cluster_sizes": f"WITH {HIST} SELECT * FROM sizes",
        "frame_signatures": f"WITH {SIGNED} SELECT * FROM sigs",
        "gram_lex": f"WITH {HIST} SELECT x.verb, x.cluster AS k, y.cluster AS l, CAST(sum(x.n * y.n) AS BIGINT) AS dot FROM hist x JOIN hist y ON x.verb = y.verb AND x.layer = y.layer AND x.value = y.value AND x.cluster <= y.cluster WHERE x.layer = 'lex' GROUP BY ALL",
        "decision_list_fixed": f"""WITH {ALL_PAIRS} SELECT lx.verb, lx.k, lx.l, round(CASE WHEN COALESCE(fr.score, 0) < -0.05 - 1e-12 THEN -1 WHEN COALESCE(ps.score, 0) < 0.5 - 1e-12 THEN -1
WHEN lx.score > 0.3 + 1e-12 THEN lx.score ELSE 0 END, 6) AS combined FROM lx LEFT JOIN ps ON lx.verb = ps.verb AND lx.k = ps.k AND lx.l = ps.l LEFT JOIN fr ON lx.verb = fr.verb AND lx.k = fr.k AND lx.l = fr.l""",
        "propagation_edges": f"WITH {EDGES} SELECT verb, layer, a, b, round(w, 6) AS w FROM edges",
        "label_scores_first_sweep": f"WITH {EDGES} SELECT verb, a, label, layer, round(score, 6) AS score FROM ls",
        "label_decision_first_sweep": f"""WITH {EDGES}, wide AS (SELECT verb, a, label, COALESCE(sum(CASE WHEN layer = 'lex' THEN score END), 0) AS lex, COALESCE(sum(CASE WHEN layer = 'pos' THEN score END), 0) AS ps,
COALESCE(sum(CASE WHEN layer = 'frame' THEN score END), 0) AS fr FROM ls GROUP BY ALL)
SELECT verb, a, label, round(CASE WHEN fr < -0.05 - 1e-12 THEN -1 WHEN ps < 0.5 - 1e-12 THEN -1 WHEN lex > 0.3 + 1e-12 THEN lex ELSE 0 END, 6) AS combined FROM wide""",
        "threshold_steps": steps(0),
        "threshold_steps_epsilon": steps(1),
        "kernel_bytes": f"""WITH {SIGNED} SELECT s.verb, CAST(8 * a * (COALESCE(v, 0) + COALESCE(f, 0) + 3 * a) AS BIGINT) AS bytes FROM (SELECT verb, count(*) AS a FROM sizes GROUP BY verb) s
LEFT JOIN (SELECT verb, count(*) AS v FROM (SELECT DISTINCT verb, layer, value FROM hist) GROUP BY verb) h ON h.verb = s.verb LEFT JOIN (SELECT verb, count(*) AS f FROM sigs GROUP BY verb) g ON g.verb = s.verb""",
        "baseline_verb": f"WITH {BASE} SELECT verb, cluster, count(*) AS n FROM base GROUP BY ALL",
        "baseline_corpus": f"""WITH {W1}, rc AS (SELECT rel, count(*) AS n FROM w1 GROUP BY ALL), rr AS (SELECT rel, row_number() OVER (ORDER BY n DESC, rel) AS r FROM rc)
SELECT CASE WHEN r < 4 THEN w1.rel ELSE 'default' END AS cluster, count(*) AS n FROM w1 JOIN rr ON w1.rel = rr.rel GROUP BY ALL""",
        "eval_baseline": f"WITH {BASE}, a AS (SELECT * FROM base), {measure()}",
        "eval_baseline_macro": f"""WITH {BASE}, a AS (SELECT * FROM base), t AS (SELECT verb, cluster, gold, count(*) AS n FROM a GROUP BY ALL),
pc AS (SELECT verb, cluster, max(n) AS h, sum(n) AS n FROM t GROUP BY ALL), cc AS (SELECT verb, gold, max(n) AS h FROM t GROUP BY ALL),
e AS (SELECT pu.verb, pu.n, pu.h / CAST(pu.n AS DOUBLE) AS p, co.h / CAST(pu.n AS DOUBLE) AS c FROM (SELECT verb, sum(h) AS h, sum(n) AS n FROM pc GROUP BY verb) pu JOIN (SELECT verb, sum(h) AS h FROM cc GROUP BY verb) co ON pu.verb = co.verb),
m AS (SELECT CAST(sum(n) AS BIGINT) AS n, avg(p) AS p, avg(c) AS c FROM e)
SELECT n, round(100 * p, 6) AS pu, round(100 * c, 6) AS co, round(100 * (2 * p * c / (p + c)), 6) AS f1 FROM m""",
        "eval_initial": f"WITH {KEYED}, a AS (SELECT * FROM keyed), {measure()}",
        "eval_two_cue": f"WITH {TWO}, a AS (SELECT * FROM keyed), {measure()}",
        "eval_trivial": f"WITH {W1}, a AS (SELECT 'singletons' AS method, verb, instance_id AS cluster, gold FROM w1 UNION ALL SELECT 'one_cluster', verb, 'all', gold FROM w1), {measure('method')}",
        "per_verb_baseline": f"WITH {BASE}, a AS (SELECT * FROM base), {measure('verb')}",
        "per_role_baseline": role_report("sum(n) / CAST(sum(total) AS DOUBLE)"),
        "per_role_clusters": role_report("avg(n / CAST(total AS DOUBLE))"),
        "position_role_pivot": f"WITH {W1} SELECT rel, " + ", ".join(f"count(*) FILTER (WHERE gold = 'A{k}') AS A{k}" for k in range(6)) + " FROM w1 GROUP BY rel",
        "position_role_cube": f"""WITH {W1}, b AS (SELECT rel, count(*) AS n FROM w1 GROUP BY rel ORDER BY n DESC, rel LIMIT 8)
SELECT rel, gold, count(*) AS n FROM w1 WHERE rel IN (SELECT rel FROM b) GROUP BY CUBE (rel, gold)""",
        "relation_share": f"""WITH {W1}, c AS (SELECT rel, count(*) AS n FROM w1 GROUP BY rel)
SELECT rel, n, round(n / CAST(sum(n) OVER () AS DOUBLE), 6) AS share, CAST(row_number() OVER (ORDER BY n DESC, rel) AS INTEGER) AS rank FROM c""",
        "sparsity_profile": f"""WITH {W1}, v AS (SELECT verb, count(DISTINCT head) AS h, count(*) AS n, count(DISTINCT frame_id) AS f FROM w1 GROUP BY verb)
SELECT count(*) AS verbs, CAST(sum(n) AS BIGINT) AS instances, CAST(sum(f) AS BIGINT) AS frames, round(avg(h), 6) AS heads_per_verb, round(sum(n) / CAST(sum(f) AS DOUBLE), 6) AS args_per_frame FROM v""",
        "consistency_baseline": f"WITH {BASE}, e AS (SELECT verb, head, count(DISTINCT cluster) AS k FROM base GROUP BY ALL) SELECT count(*) AS pairs, round(avg(k), 6) AS mean_clusters FROM e",
        "top_clusters_heads": f"""WITH {BASE}, c AS (SELECT verb, cluster, head, count(*) AS n FROM base GROUP BY ALL), z AS (SELECT verb, cluster, CAST(sum(n) AS BIGINT) AS size FROM c GROUP BY ALL),
tz AS (SELECT *, CAST(row_number() OVER (PARTITION BY verb ORDER BY size DESC, cluster) AS INTEGER) AS cluster_rank FROM z),
hz AS (SELECT *, CAST(row_number() OVER (PARTITION BY verb, cluster ORDER BY n DESC, head) AS INTEGER) AS head_rank FROM c)
SELECT tz.verb, cluster_rank, tz.cluster, size, head_rank, head, n FROM tz JOIN hz ON tz.verb = hz.verb AND tz.cluster = hz.cluster WHERE cluster_rank <= 5 AND head_rank <= 10""",
        "bins_alternation": f"WITH {BASE}, {LEXICON}, a AS (SELECT base.*, n_alternations FROM base JOIN lexicon USING (verb)), {measure('n_alternations')}",
        "bins_polysemy": f"WITH {BASE}, {LEXICON}, a AS (SELECT base.*, n_classes FROM base JOIN lexicon USING (verb)), {measure('n_classes')}",
        "identification_pr": f"""WITH {w1()}, {w1('gold', 'auto', 'wa')}, c AS (SELECT (SELECT count(*) FROM wa) AS found, (SELECT count(*) FROM w1) AS gold, (SELECT count(*) FROM wa JOIN w1 USING (instance_id)) AS both_n)
SELECT found, gold, both_n AS "both", round(100 * (both_n / CAST(found AS DOUBLE)), 6) AS precision, round(100 * (both_n / CAST(gold AS DOUBLE)), 6) AS recall FROM c""",
        "doc_lang_metric": f"""WITH a AS (SELECT source AS verb, CAST(doc_id AS VARCHAR) AS cluster, lang AS gold, unnest(regexp_extract_all(lower(text), '[^ \\t\\n]+')) AS w FROM documents), {measure()}""",
        "quality_metric": f"WITH a AS (SELECT source AS verb, lang AS cluster, CAST(quality AS VARCHAR) AS gold FROM labels JOIN documents USING (doc_id)), {measure()}",
        "toxicity_metric": f"WITH a AS (SELECT source AS verb, lang AS cluster, CAST(toxic AS VARCHAR) AS gold FROM labels JOIN documents USING (doc_id)), {measure()}",
        "scaling_counts": f"WITH {SIGNED} SELECT (SELECT count(*) FROM keyed) AS instances, (SELECT count(DISTINCT frame_id) FROM keyed) AS frames, (SELECT count(*) FROM sizes) AS clusters, (SELECT count(*) FROM hist) AS hist_rows, (SELECT count(*) FROM sigs) AS signatures",
        "string_normalise_whole": r"""WITH f AS (SELECT doc_id, string_split(lower(text), ' ') AS w FROM documents)
SELECT doc_id, array_to_string(list_transform(w, lambda x: CASE WHEN regexp_matches(x, '^\$[0-9][0-9.,]*$') THEN '$CD' WHEN regexp_matches(x, '^[0-9][0-9.,]*$') THEN 'CD' ELSE x END), ' ') AS lemmas FROM f""",
        # Relational and time operators.
        "range_frames": """SELECT o_orderkey, count(*) OVER (PARTITION BY o_custkey ORDER BY date_diff('day', DATE '1970-01-01', CAST(o_orderdate AS DATE)) RANGE BETWEEN 90 PRECEDING AND CURRENT ROW) AS in_90_days FROM orders""",
        "percentiles_events": """WITH e AS (SELECT *, CAST(json_extract(props, '$.k') AS INTEGER) AS k FROM events), r AS (SELECT *, row_number() OVER (PARTITION BY event_type ORDER BY ts, event_id) AS up, row_number() OVER (PARTITION BY event_type ORDER BY ts DESC, event_id DESC) AS down FROM e)
SELECT event_type, quantile_disc(k, 0.25) AS lower, quantile_disc(k, 0.5) AS middle, quantile_disc(k, 0.75) AS upper, max(event_id) FILTER (WHERE up = 1) AS first_event, max(event_id) FILTER (WHERE down = 1) AS last_event FROM r GROUP BY event_type""",
        "unpivot_roles": f"WITH {W1} SELECT r.rel, g.gold, count(w1.gold) AS n FROM (SELECT DISTINCT rel FROM w1) r CROSS JOIN (SELECT 'A' || k AS gold FROM range(6) t(k)) g LEFT JOIN w1 ON w1.rel = r.rel AND w1.gold = g.gold GROUP BY ALL",
        "string_distance": """SELECT c_custkey, CAST(levenshtein(c_name, c_mktsegment) AS INTEGER) AS distance, translate(c_mktsegment, 'AEIOU', '12345') AS coded, regexp_extract(c_name, '0*([0-9]+)$', 1) AS number FROM customer""",
        "map_ops": f"""WITH {W1}, t AS (SELECT verb, pos, count(*) AS n, bool_or(voice = 'active') AS a, bool_or(voice = 'passive') AS p FROM w1 GROUP BY ALL)
SELECT verb, string_agg(pos, ',' ORDER BY pos) AS tags, CAST(COALESCE(sum(n) FILTER (WHERE pos = 'NN'), 0) AS BIGINT) AS nouns, CAST(COALESCE(sum(n) FILTER (WHERE pos <> 'NN'), 0) AS BIGINT) AS others, bool_or(a AND p) AS shared FROM t GROUP BY verb""",
        "stratified_sample_orders": "SELECT o_orderkey, o_orderpriority FROM (SELECT *, row_number() OVER (PARTITION BY o_orderpriority ORDER BY md5('7|' || o_orderkey), o_orderkey) AS r FROM orders) WHERE r <= 20",
        "json_props": "SELECT event_id, user_id, event_type, CAST(json_extract(props, '$.k') AS INTEGER) AS k, CAST(json_extract(props, '$.k') AS INTEGER) AS kv FROM events",
        "asof_events": """SELECT event_id, last_value(CASE WHEN event_type = 'purchase' THEN event_id END IGNORE NULLS) OVER (PARTITION BY user_id ORDER BY ts, event_id ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING) AS last_purchase FROM events""",
        "interval_overlap": """WITH e AS (SELECT user_id % 10 AS key, event_id AS id, CAST(floor(epoch(ts)) AS BIGINT) AS s, event_type FROM events)
SELECT a.key, a.id AS a_id, b.id AS b_id FROM e a JOIN e b ON a.key = b.key AND a.s <= b.s + 600 AND b.s <= a.s + 600 WHERE a.event_type = 'click' AND b.event_type = 'purchase'""",
        "set_ops": f"""WITH {W1}, x AS (SELECT DISTINCT verb, head FROM w1 WHERE voice = 'active'), y AS (SELECT DISTINCT verb, head FROM w1 WHERE voice = 'passive')
SELECT 'both' AS op, count(*) AS n FROM (SELECT * FROM x INTERSECT SELECT * FROM y) UNION ALL SELECT 'active_only', count(*) FROM (SELECT * FROM x EXCEPT SELECT * FROM y) UNION ALL SELECT 'either', count(*) FROM (SELECT * FROM x UNION SELECT * FROM y)""",
        "semi_anti_args": f"""WITH {w1()}, {w1('gold', 'auto', 'wa')} SELECT 'kept' AS op, count(*) AS n FROM wa WHERE instance_id IN (SELECT instance_id FROM w1)
UNION ALL SELECT 'missed', count(*) FROM w1 WHERE instance_id NOT IN (SELECT instance_id FROM wa) UNION ALL SELECT 'wrong', count(*) FROM wa WHERE instance_id NOT IN (SELECT instance_id FROM w1)""",
        "window_functions": """SELECT o_orderkey, CAST(row_number() OVER w AS INTEGER) AS nth, lag(o_orderkey) OVER w AS previous, lead(o_orderkey) OVER w AS following, CAST(ntile(4) OVER w AS INTEGER) AS quarter,
count(*) OVER (PARTITION BY o_custkey ORDER BY o_orderdate, o_orderkey ROWS BETWEEN 2 PRECEDING AND CURRENT ROW) AS recent FROM orders WINDOW w AS (PARTITION BY o_custkey ORDER BY o_orderdate, o_orderkey)""",
        "date_ops": """SELECT strftime(date_trunc('month', o_orderdate), '%Y-%m') AS month, o_orderstatus, count(*) AS n, CAST(max(date_diff('day', DATE '1992-01-01', CAST(o_orderdate AS DATE))) AS INTEGER) AS last_day FROM orders GROUP BY ALL""",
        "rollup_orders": "SELECT r_name, n_name, count(*) AS customers FROM customer JOIN nation ON c_nationkey = n_nationkey JOIN region ON n_regionkey = r_regionkey GROUP BY ROLLUP (r_name, n_name)",
        "larger_partners": f"WITH {HIST} SELECT a.verb, a.cluster, count(*) AS candidates FROM sizes a JOIN sizes b ON a.verb = b.verb AND b.size > a.size GROUP BY ALL",
        "grouping_sets_roles": f"WITH {W1} SELECT voice, side, count(*) AS n FROM w1 GROUP BY GROUPING SETS ((voice), (side), ())",
        "topk_heads": f"WITH {W1}, c AS (SELECT verb, head, count(*) AS n FROM w1 GROUP BY ALL), r AS (SELECT *, CAST(row_number() OVER (PARTITION BY verb ORDER BY n DESC, head) AS INTEGER) AS rank FROM c) SELECT * FROM r WHERE rank <= 3",
        "salted_sums": f"WITH {W1} SELECT gold, count(*) AS n FROM w1 GROUP BY gold",
        "limit_top_orders": "SELECT o_orderkey, o_totalprice FROM orders ORDER BY o_totalprice DESC, o_orderkey LIMIT 25",
        "events_with_customers": "SELECT event_id, user_id, event_type, ts, c_mktsegment FROM events LEFT JOIN customer ON user_id = c_custkey",
        "session_frames": """WITH g AS (SELECT *, CASE WHEN ts < lag(ts) OVER (PARTITION BY user_id ORDER BY ts) + INTERVAL 30 MINUTE THEN 0 ELSE 1 END AS new FROM events),
s AS (SELECT *, sum(new) OVER (PARTITION BY user_id ORDER BY ts ROWS UNBOUNDED PRECEDING) AS k FROM g)
SELECT user_id, min(ts) AS start, max(ts) + INTERVAL 30 MINUTE AS "end", count(*) AS n FROM s GROUP BY user_id, k""",
    }
    o |= {
        "sweeps_labels": f"WITH {sweeps()} SELECT verb, cluster, count(*) AS n FROM swept GROUP BY ALL",
        "sweeps_metric": f"WITH {sweeps()}, a AS (SELECT * FROM swept), {measure()}",
        "sweeps_seeded": f"WITH {sweeps(True)}, a AS (SELECT * FROM swept), {measure()}",
        "sweeps_per_verb": f"WITH {sweeps()}, a AS (SELECT * FROM swept), {measure('verb')}",
        "sweeps_per_role": role_report("sum(n) / CAST(sum(total) AS DOUBLE)", sweeps(), "swept"),
        "sweeps_consistency": f"WITH {sweeps()}, e AS (SELECT verb, head, count(DISTINCT cluster) AS k FROM swept GROUP BY ALL) SELECT count(*) AS pairs, round(avg(k), 6) AS mean_clusters FROM e",
        "sweeps_overlap": f"""WITH {sweeps()}{RANKED}, bt AS (SELECT b.verb, b.cluster AS ca, s.cluster AS cb, count(*) AS n FROM base b JOIN swept s ON s.instance_id = b.instance_id GROUP BY ALL),
mx AS (SELECT verb, ca, max(n) AS h, sum(n) AS n FROM bt GROUP BY ALL) SELECT verb, CAST(sum(n) AS BIGINT) AS n, round(100 * sum(h) / CAST(sum(n) AS DOUBLE), 6) AS overlap FROM mx GROUP BY verb""",
        "sweeps_verdict": f"""SELECT m.*, b.pu AS base_pu, b.f1 AS base_f1, m.pu > b.pu AS adequate, m.f1 > b.f1 AS non_trivial FROM (WITH {sweeps()},
a AS (SELECT 'sweeps' AS method, verb, cluster, gold FROM swept UNION ALL SELECT 'initial', verb, cluster, gold FROM keyed UNION ALL SELECT 'one_cluster', verb, 'all', gold FROM w1), {measure('method')}) m
CROSS JOIN (WITH {BASE}, a AS (SELECT * FROM base), {measure()}) b""",
        "first_partners": f"""WITH {ALL_PAIRS}, cm AS (SELECT lx.verb, lx.k, lx.l, lx.score FROM lx LEFT JOIN ps ON lx.verb = ps.verb AND lx.k = ps.k AND lx.l = ps.l LEFT JOIN fr ON lx.verb = fr.verb AND lx.k = fr.k AND lx.l = fr.l
WHERE COALESCE(fr.score, 0) >= -0.05 - 1e-12 AND COALESCE(ps.score, 0) >= 0.5 - 1e-12 AND lx.score > 0.3 + 1e-12),
bo AS (SELECT verb, k, l, score FROM cm UNION ALL SELECT verb, l, k, score FROM cm),
rk AS (SELECT bo.*, row_number() OVER (PARTITION BY bo.verb, k ORDER BY round(score, 9) DESC, zl.size DESC, l) AS r FROM bo JOIN sizes zk ON zk.verb = bo.verb AND zk.cluster = k JOIN sizes zl ON zl.verb = bo.verb AND zl.cluster = l
WHERE zl.size > zk.size OR (zl.size = zk.size AND l < k))
SELECT verb, k AS cluster, l AS partner, round(score, 6) AS score FROM rk WHERE r = 1""",
        "naive_cost": f"WITH {HIST} SELECT verb, CAST((sum(size) * sum(size) - sum(size * size)) // 2 AS BIGINT) AS instance_pairs, count(*) * (count(*) - 1) // 2 AS cluster_pairs FROM sizes GROUP BY verb",
        "german_arguments": f"WITH {TREES} SELECT * FROM trees",
        "german_metric": f"WITH {TREES}, a AS (SELECT *, rel || '|' || prep AS cluster FROM trees), {measure()}",
        "edges_all_verbs": f"""WITH {W1}, c AS (SELECT 'lex' AS layer, verb, head AS v, count(*) AS k FROM w1 GROUP BY ALL UNION ALL SELECT 'pos', verb, pos, count(*) FROM w1 GROUP BY ALL
UNION ALL SELECT 'frame', verb, CAST(frame_id AS VARCHAR), count(*) FROM w1 GROUP BY ALL)
SELECT layer, CAST(sum(k * (k - 1) // 2) AS BIGINT) AS n, CAST(sum(k * (k - 1) // 2) AS DOUBLE) * CASE WHEN layer = 'frame' THEN -1 ELSE 1 END AS w FROM c WHERE k > 1 GROUP BY layer""",
        "array_ops_whole": """WITH d AS (SELECT doc_id, string_split(text, ' ') AS w FROM documents)
SELECT doc_id, CAST(len(list_filter(w, lambda x: length(x) > 4)) AS INTEGER) AS long_words, CAST(list_sum(list_transform(w, lambda x: length(x))) AS BIGINT) AS chars, list_contains(w, 'the') AS has_the,
array_to_string(list_sort(list_distinct(w))[1:2], '|') AS first_two FROM d""",
    }
    event = "SELECT CAST(user_id % 10 AS VARCHAR) AS verb, 'k' || CAST(floor(CAST(json_extract(props, '$.k') AS INTEGER) / 10) AS BIGINT) AS head, ts FROM events"
    o["tumbling_counts"] = f"SELECT verb, head, date_trunc('hour', ts) AS start, count(*) AS n FROM ({event}) GROUP BY ALL"
    o["sliding_counts"] = f"SELECT verb, head, date_trunc('hour', ts) - INTERVAL 1 HOUR * k AS start, count(*) AS n FROM ({event}), (VALUES (0), (1)) z(k) GROUP BY ALL"
    settings = []
    for p in ("gold", "auto"):
        for a in ("gold", "auto"):
            settings.append(f"SELECT * FROM (WITH {w1(p, a)}{RANKED}, a AS (SELECT * FROM base), {measure()}) CROSS JOIN (SELECT '{p}' AS parse_kind, '{a}' AS arg_kind)")
    o["noise_auto_settings"] = " UNION ALL ".join(settings)
    for layer, how in (("lex", "avgmax"), ("pos", "avgmax"), ("frame", "avgmax"), ("lex", "cosine"), ("pos", "cosine"), ("lex", "density"), ("lex", "matching")):
        o[f"pair_{how}_{layer}"] = f"WITH {SIGNED}, {pair(layer, how)} SELECT verb, k, l, round(score, 6) AS score FROM pairs"
    return o
