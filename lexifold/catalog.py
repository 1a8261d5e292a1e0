"""Registered queries of the string-dictionary engine and their SQL in DuckDB."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import Window as W
from pyspark.sql import functions as F

from .functions import bounds, sqlapi
from .operators import baselines, coding, layouts, query, trie
from .plans import blocks, cost
from .sources import tables
from .sources.tables import dictionary, patterns, read
from .streaming import queries as streams

Query = Callable[[SparkSession, str], DataFrame]
Q: dict[str, Query] = {}
SQL: dict[str, str] = {}


def put(name: str, f: Query, sql: str | None = None) -> None:
    Q[name] = f
    if sql:
        SQL[name] = sql


# ---- SQL parts -------------------------------------------------------------------------


#: Sets of long strings, whose common prefixes are found by bisection in SQL.
LONG_SETS = ("mixed", "document", "conversation", "html")
#: Sets that are no single column: the hard family with 256 strings; customers' names and documents together.
OWN_SETS = {
    "hard": "SELECT repeat('0', 256) || lpad(bin(i), 8, '0') AS s FROM range(256) AS t(i)",
    "mixed": "SELECT c_name AS s FROM customer WHERE c_name IS NOT NULL UNION SELECT text FROM documents WHERE text IS NOT NULL",
}


def _lcp(a: str, b: str) -> str:
    least = f"least(length({a}), length({b}))"
    return f"coalesce(list_position(list_transform(range(1, {least} + 1), lambda i: {a}[i] = {b}[i]), false) - 1, {least})"


def _long_lcp(a: str, b: str) -> str:
    """The same by bisection, for strings of up to 2^20 characters: halves that are equal are added up."""
    return f"list_reduce([0, 524288, 262144, 131072, 65536, 32768, 16384, 8192, 4096, 2048, 1024, 512, 256, 128, 64, 32, 16, 8, 4, 2, 1], lambda have, more: CASE WHEN left({a}, have + more) = left({b}, have + more) THEN have + more ELSE have END)"


def ranked(name: str = "url") -> str:
    if name in OWN_SETS:
        return f"r AS (SELECT row_number() OVER (ORDER BY s) AS rank, s FROM ({OWN_SETS[name]}))"
    table, column = tables.COLUMNS[name]
    return f"r AS (SELECT row_number() OVER (ORDER BY s) AS rank, s FROM (SELECT DISTINCT CAST({column} AS VARCHAR) AS s FROM {table} WHERE {column} IS NOT NULL))"


def lagged(name: str = "url") -> str:
    return ranked(name) + f", g AS (SELECT rank, s, lag(s) OVER (ORDER BY rank) AS p FROM r), l AS (SELECT rank, s, p, CAST(CASE WHEN p IS NULL THEN 0 ELSE {(_long_lcp if name in LONG_SETS else _lcp)('s', 'p')} END AS BIGINT) AS lcp FROM g)"


def counted(name: str = "url") -> str:
    return (
        lagged(name)
        + """, c AS (SELECT count(*) AS k, CAST(sum(length(s) + 1) AS BIGINT) AS n, CAST(sum(length(s) + 1 - lcp) AS BIGINT) AS e,
  CAST(sum(CASE WHEN rank > 1 THEN length(p) + 1 - lcp ELSE 0 END) AS BIGINT) AS sd, coalesce(sum(CASE WHEN rank > 1 THEN log2(lcp + 1) END), 0) AS ll,
  count(DISTINCT CASE WHEN rank > 1 THEN left(s, lcp) END) + (CASE WHEN count(*) FILTER (rank > 1 AND lcp = 0) > 0 THEN 0 ELSE 1 END) AS ki,
  (SELECT count(DISTINCT x) + 1 FROM (SELECT unnest(string_split(s, '')) AS x FROM r) WHERE x <> '') AS sg FROM l),
m AS (SELECT *, k + ki AS t FROM c)"""
    )


def counted_long(name: str) -> str:
    """The same counts in bytes, for sets of long strings of any characters: two hexadecimal digits a byte."""
    return (
        ranked(name)
        + f""", x AS (SELECT rank, hex(encode(s)) || '00' AS x FROM r), g AS (SELECT rank, x, lag(x) OVER (ORDER BY rank) AS p FROM x),
l AS (SELECT rank, x, p, CAST(CASE WHEN p IS NULL THEN 0 ELSE {_long_lcp("x", "p")} // 2 END AS BIGINT) AS lcp FROM g), c AS (SELECT count(*) AS k, CAST(sum(length(x) // 2) AS BIGINT) AS n, CAST(sum(length(x) // 2 - lcp) AS BIGINT) AS e,
  CAST(sum(CASE WHEN rank > 1 THEN length(p) // 2 - lcp ELSE 0 END) AS BIGINT) AS sd, coalesce(sum(CASE WHEN rank > 1 THEN log2(lcp + 1) END), 0) AS ll,
  count(DISTINCT CASE WHEN rank > 1 THEN left(x, 2 * lcp) END) + (CASE WHEN count(*) FILTER (rank > 1 AND lcp = 0) > 0 THEN 0 ELSE 1 END) AS ki,
  (SELECT count(DISTINCT y) + 1 FROM (SELECT unnest(regexp_extract_all(hex(encode(s)), '..')) AS y FROM r)) AS sg FROM l),
m AS (SELECT *, k + ki AS t FROM c)"""
    )


def b(m: str, n: str) -> str:
    return f"((lgamma(({m}) + 1) - lgamma(({n}) + 1) - lgamma(({m}) - ({n}) + 1)) / ln(2))"


def metric_sql(metrics: dict[str, str], name: str = "url") -> str:
    parts = " UNION ALL ".join(f"SELECT '{k}' AS metric, round(CAST({v} AS DOUBLE), 3) AS value FROM m" for k, v in metrics.items())
    return f"WITH {counted(name)} {parts}"


#: Patterns from every string of the set.
PATTERNS = """pats AS (SELECT DISTINCT p FROM (
  SELECT unnest([s, left(s, 1), left(s, 4), left(s, CAST(floor(length(s) / 2) AS BIGINT)), left(s, length(s) - 1), regexp_extract(s, '^https?://[^/]+', 0),
    s || '~', left(s, length(s) - 1) || '!', reverse(s), '', '!', chr(1114111)]) AS p FROM r)),
q AS (SELECT row_number() OVER (ORDER BY p) AS qid, p AS pattern FROM pats)"""


def asked(name: str = "url") -> str:
    return f"WITH {ranked(name)}, {PATTERNS} "


ANSWERS = {
    "member": "SELECT qid, pattern, EXISTS (SELECT 1 FROM r WHERE s = pattern) AS found FROM q",
    "rank": "SELECT qid, count(s) AS rank FROM q LEFT JOIN r ON s <= pattern GROUP BY qid",
    "prefix_range": "SELECT qid, rank, s FROM q JOIN r ON starts_with(s, pattern)",
    "prefix_count": "SELECT qid, min(rank) AS lo, max(rank) AS hi, count(*) AS n FROM q JOIN r ON starts_with(s, pattern) GROUP BY qid",
    "select": "SELECT rank, s FROM r",
}


def _ranks(ss) -> DataFrame:
    """Every rank, and the ones below and above all."""
    return ss.df.select("rank").unionAll(ss.spark.createDataFrame([(0,), (ss.size + 1,)], "rank long"))


_BUILT: dict[tuple, blocks.Dictionary] = {}


def index(spark: SparkSession, sf_dir: str, codec: str, name: str = "url", block: int | None = None, eps: float = 1.0) -> blocks.Dictionary:
    """A block dictionary, built once per session and kept by path."""
    key = (spark.sparkContext.applicationId, sf_dir, codec, name, block, eps)
    if key not in _BUILT:
        weights = None
        if codec == "weighted":
            weights = _weights(spark, sf_dir, name).select("s", F.col("n").cast("double").alias("q"))
        _BUILT[key] = blocks.build(dictionary(spark, sf_dir, name), codec, block, weights, eps)
    return _BUILT[key]


def _weights(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    """(s, n, q): how often each string is asked for; a skewed, fixed rule for columns that no fact table refers to."""
    if name == "c_name":
        return tables.weights_customers(spark, sf_dir)
    if name == "p_name":
        return tables.weights_parts(spark, sf_dir)
    return tables.shares(dictionary(spark, sf_dir, name).df.select("s", F.expr("1000000 div (1 + (rank * 7919) % 10007)").alias("n")))


def weights_sql(name: str) -> str:
    own = {
        "c_name": "SELECT c_name AS s, count(*) AS n FROM orders JOIN customer ON o_custkey = c_custkey GROUP BY 1",
        "p_name": "SELECT p_name AS s, count(*) AS n FROM lineitem JOIN part ON l_partkey = p_partkey GROUP BY 1",
    }
    return own.get(name, "SELECT s, CAST(1000000 // (1 + (rank * 7919) % 10007) AS BIGINT) AS n FROM r")


def _url(f: Callable) -> Query:
    return lambda spark, d: f(dictionary(spark, d, "url"))


def _counts(metrics: Callable[[], dict], name: str = "url") -> Query:
    """``metrics`` makes its Columns when the query runs: this module is imported without a session too."""
    return lambda spark, d: cost.metric_rows(trie.counts(dictionary(spark, d, name)), metrics())


# ---- measures --------------------------------------------------------------------------

E, K, N, T, S = "e_chars", "k_strings", "n_chars", "t_nodes", "sigma"


def _front_up():
    return bounds.front_upper(E, K, N, S)


def _rear_up():
    return bounds.rear_upper(E, K, S)


def _lt():
    return bounds.lt(E, T, S)


LT_SQL = f"e * log2(sg) + {b('e', 't - 1')}"
FRONT_SQL = f"e * log2(sg) + {b('e', 'k - 1')} + {b('n', 'k - 1')}"
REAR_SQL = f"e * log2(sg) + 2 * {b('e', 'k - 1')}"
LOG_E = "log2(exp(1))"


def _measures() -> None:
    put("set_build", lambda s, d: tables.string_set(read(s, d, "pages"), "url").df.select("rank", "s"), f"WITH {ranked()} SELECT rank, s FROM r")
    put("set_stats", _url(trie.set_stats), f"WITH {lagged()} SELECT count(*) AS k_strings, CAST(sum(length(s)) AS BIGINT) AS n_chars, CAST(max(length(s)) AS BIGINT) AS longest, count(*) FILTER (lcp = length(p)) AS prefix_pairs, (SELECT count(DISTINCT x) + 1 FROM (SELECT unnest(string_split(s, '')) AS x FROM r) WHERE x <> '') AS sigma FROM l")
    put("lcp_array", _url(lambda ss: ss.df.select("rank", "lcp")), f"WITH {lagged()} SELECT rank, lcp FROM l")
    put("trie_counts", _url(lambda ss: trie.counts(ss).select(K, N, E, "k_internal", T, S)), f"WITH {counted()} SELECT k AS k_strings, n AS n_chars, e AS e_chars, ki AS k_internal, t AS t_nodes, sg AS sigma FROM m")
    put(
        "trie_nodes",
        _url(trie.nodes),
        f"WITH {lagged()}, x AS (SELECT DISTINCT left(s, lcp) AS prefix FROM l WHERE rank > 1 UNION SELECT ''), y AS (SELECT prefix, rank, CASE WHEN length(s) = length(prefix) THEN '' ELSE s[length(prefix) + 1] END AS c FROM x JOIN r ON starts_with(s, prefix)) SELECT prefix, length(prefix) AS depth, min(rank) AS lo, max(rank) AS hi, count(DISTINCT c) AS degree FROM y GROUP BY prefix",
    )
    put(
        "trie_edges",
        _url(lambda ss: trie.edges(ss).select("lo", "child_depth", "parent_depth", F.ascii("symbol").cast("long").alias("symbol"), F.length("label").cast("long").alias("rest"))),
        f"WITH {lagged()}, x AS (SELECT DISTINCT left(s, lcp) AS v FROM l WHERE rank > 1 UNION SELECT ''), ch AS (SELECT v, length(v) AS d, min(rank) AS lo FROM x JOIN r ON starts_with(s, v) WHERE v <> '' GROUP BY v UNION ALL SELECT s || chr(1), length(s) + 1, rank FROM r), par AS (SELECT ch.lo, ch.d, max(length(x.v)) AS pd FROM ch JOIN x ON starts_with(ch.v, x.v) AND length(x.v) < ch.d GROUP BY ch.lo, ch.d) SELECT lo, d AS child_depth, pd AS parent_depth, CAST(CASE WHEN pd = length(s) THEN 0 ELSE ascii(s[pd + 1]) END AS BIGINT) AS symbol, d - pd - 1 AS rest FROM par JOIN r ON lo = rank",
    )
    put("lb_trie", _counts(lambda: {"trie": _lt()}), metric_sql({"trie": LT_SQL}))
    put("lb_trie_parts", _counts(lambda: bounds.lt_parts(E, T, "k_internal", S)), metric_sql({"rest_characters": f"(e - t + 1) * log2(sg) + {b('e', 't - 1')}", "tree_and_branching": f"t + ki * {b('sg', '2')}", "branching_characters": "(t - 1) * log2(sg)"}))
    put("lb_cardinal", _counts(lambda: {f: bounds.cardinal(E, S, f) for f in ("exact", "floor", "limit")}), metric_sql({"exact": f"{b('e * sg + 1', 'e')} - log2(e * sg + 1)", "floor": "e * log2(sg) + e - log2(e * sg)", "limit": f"e * log2(sg) + e * {LOG_E}"}))
    put("naive_count", _counts(lambda: {"naive": bounds.naive(N, K, S)}), metric_sql({"naive": f"n * log2(sg) + {b('n + k - 1', 'k - 1')}"}))
    put("bits_tree_plus_labels", _counts(lambda: {"tree_plus_labels": bounds.tree_plus_labels(E, T, S)}), metric_sql({"tree_plus_labels": f"{LT_SQL} + {b('2 * t', 't')}"}))
    put("binary_array_bits", _counts(lambda: {"separators": bounds.log2_binom(E, F.col(K) - 1), "lengths": bounds.log2_binom(N, F.col(K) - 1)}), metric_sql({"separators": b("e", "k - 1"), "lengths": b("n", "k - 1")}))
    put("front_bits_lower", _counts(lambda: {"front_lower": bounds.front_lower(E, K, S, "log_lcp")}), metric_sql({"front_lower": f"e * log2(sg) + {b('e', 'k - 1')} + ll"}))
    put("front_bits_upper", _counts(lambda: {"front_upper": _front_up()}), metric_sql({"front_upper": FRONT_SQL}))
    put("rear_bits_upper", _counts(lambda: {"rear_upper": _rear_up()}), metric_sql({"rear_upper": REAR_SQL}))
    put("rear_vs_lt", _counts(lambda: {"ratio": _rear_up() / _lt(), "constant": bounds.rear_constant(S)}), metric_sql({"ratio": f"({REAR_SQL}) / ({LT_SQL})", "constant": f"1 + 4 * (1 + {LOG_E}) / (2 * log2(sg) + 1)"}))
    put("front_vs_lt", _counts(lambda: {"ratio": _front_up() / _lt(), "gap": bounds.front_gap(K, N)}), metric_sql({"ratio": f"({FRONT_SQL}) / ({LT_SQL})", "gap": "k * log2(n / k)"}))
    put("separator_cost", _counts(lambda: {"separators": bounds.separator_cost(E, K)}), metric_sql({"separators": b("e", "k - 1")}))


# ---- encodings -------------------------------------------------------------------------


def restart_sql(eps: float, name: str = "url") -> str:
    c = coding.restart_constant(eps)
    return f"""WITH RECURSIVE {lagged(name)}, z AS (
  SELECT rank, length(s) AS n, CAST(length(s) AS BIGINT) AS since, true AS copied, CAST(0 AS BIGINT) AS lcp FROM l WHERE rank = 1
  UNION ALL SELECT l.rank, length(l.s), CASE WHEN w.whole THEN length(l.s) ELSE z.since + length(l.s) - l.lcp END, w.whole, CASE WHEN w.whole THEN 0 ELSE l.lcp END
  FROM z JOIN l ON l.rank = z.rank + 1, LATERAL (SELECT l.lcp = 0 OR z.since + length(l.s) - l.lcp > {c} * length(l.s) AS whole) w)"""


def restart_bound_sql(eps: float) -> str:
    return restart_sql(eps) + f" SELECT CAST({eps} AS DOUBLE) AS eps, CAST(sum(z.n - z.lcp) AS BIGINT) AS emitted, round(CAST({1 + eps} * sum(z.n - l.lcp) AS DOUBLE), 3) AS bound, count(*) FILTER (copied) AS copied, round(max(since / greatest(n, 1)), 3) AS max_decode, CAST({round(coding.restart_constant(eps), 3)} AS DOUBLE) AS \"limit\" FROM z JOIN l USING (rank)"


def _encodings() -> None:
    cut = "substring(s, lcp + 1)"
    put("front_encode", _url(coding.front_encode), f"WITH {lagged()} SELECT rank, lcp, {cut} AS suffix FROM l")
    put("rear_encode", _url(coding.rear_encode), f"WITH {lagged()} SELECT rank, CAST(coalesce(length(p), 0) - lcp AS BIGINT) AS drop, {cut} AS suffix FROM l")
    put("front_decode", _url(lambda ss: coding.decode(coding.front_encode(ss), "front", ss.df.select("rank", "s"), 64)), f"WITH {ranked()} SELECT rank, s FROM r")
    put("rear_decode", _url(lambda ss: coding.decode(coding.rear_encode(ss), "rear", ss.df.select("rank", "s"), 64)), f"WITH {ranked()} SELECT rank, s FROM r")
    put("front_bucketed", _url(lambda ss: coding.front_bucketed(ss, 16)), f"WITH {lagged()} SELECT (rank - 1) // 16 AS bucket, rank, CASE WHEN (rank - 1) % 16 = 0 THEN 0 ELSE lcp END AS lcp, CASE WHEN (rank - 1) % 16 = 0 THEN s ELSE {cut} END AS suffix FROM l")
    put("rear_drop_sum", _url(coding.rear_path_lengths), f"WITH {counted()} SELECT sd AS sum_drop, e AS e_chars, sd <= e AS within FROM m")
    put("front_bits_realised", _url(lambda ss: coding.front_pack(ss).agg(F.sum("symbol_bits").alias("symbol_bits"), F.sum("lcp_bits").alias("lcp_bits"))), f"WITH {lagged()} SELECT CAST(sum((length(s) + 1 - lcp) * 8) AS BIGINT) AS symbol_bits, CAST(sum(2 * floor(log2(lcp + 1)) + 1) AS BIGINT) AS lcp_bits FROM l")
    put("hard_case", tables.hard_customers, "SELECT repeat('0', 256) || lpad(bin(c_custkey), 64, '0') AS s FROM customer")
    put("restart_encode", _url(lambda ss: coding.restart_encode(ss, 1.0).select("rank", "lcp", "suffix", "copied")), restart_sql(1.0) + " SELECT z.rank, z.lcp, substring(l.s, z.lcp + 1) AS suffix, copied FROM z JOIN l USING (rank)")
    put("restart_bound", _url(lambda ss: coding.restart_audit(ss, 1.0)), restart_bound_sql(1.0))
    put("restart_blocks", _url(lambda ss: coding.restart_blocks(ss, 1.0)), restart_sql(1.0) + ", y AS (SELECT sum(CAST(copied AS INT)) OVER (ORDER BY rank) AS block_id, n - lcp AS c FROM z) SELECT CAST(block_id AS BIGINT) AS block_id, count(*) AS n, CAST(sum(c) AS BIGINT) AS chars FROM y GROUP BY block_id")
    put("preorder_equivalence", _url(lambda ss: trie.labels_by_leaf(ss).select("rank", F.replace("suffix", F.lit("\0")).alias("suffix"))), f"WITH {lagged()} SELECT rank, {cut} AS suffix FROM l")


# ---- dictionaries ----------------------------------------------------------------------


def _build(ix: blocks.Dictionary) -> DataFrame:
    """codec, blocks, strings; the bits are in space_realised."""
    return ix.blocks.groupBy("codec").agg(F.count("*").alias("blocks"), F.sum("n").alias("strings"))


def _build_sql(codec: str, name: str) -> str:
    """Blocks by codec: by whether a restart run copies a string in them and, under the cap, by their own lower bound."""
    base = restart_sql(1.0, name) + SAMPLED_SQL
    if codec not in ("sampled", "capped"):
        return base + f" SELECT '{codec}' AS codec, count(*) AS blocks, CAST((SELECT count(*) FROM r) AS BIGINT) AS strings FROM sb"
    n = ", nb AS (SELECT (rank - 1) // w AS block_id, count(*) AS n FROM r, bs GROUP BY 1)"
    if codec == "sampled":
        return base + n + " SELECT CASE WHEN valid THEN 'centroid' ELSE 'rear' END AS codec, count(*) AS blocks, CAST(sum(n) AS BIGINT) AS strings FROM sb JOIN nb USING (block_id) GROUP BY 1"
    return (
        base
        + f""", hb AS (SELECT rank, (rank - 1) // w AS block_id, hex(encode(s)) || '00' AS x FROM r, bs), lb AS (SELECT *, lag(x) OVER (PARTITION BY block_id ORDER BY rank) AS q FROM hb),
vb AS (SELECT *, CASE WHEN q IS NULL THEN 0 ELSE {_long_lcp("x", "q")} // 2 END AS v FROM lb),
cb AS (SELECT block_id, count(*) AS n, CAST(sum(length(x) // 2 - v) AS BIGINT) AS e, count(*) + count(DISTINCT left(x, 2 * v)) FILTER (q IS NOT NULL) + CASE WHEN count(*) FILTER (q IS NOT NULL AND v = 0) > 0 THEN 0 ELSE 1 END AS t FROM vb GROUP BY 1),
sz AS (SELECT count(*) + 1 AS sg FROM (SELECT DISTINCT unnest(regexp_extract_all(hex(encode(s)), '..')) FROM r)), kb AS (SELECT log2(greatest(count(*), 2)) ** 4 AS most FROM r)
SELECT CASE WHEN NOT valid THEN 'rear' WHEN e * log2(sg) + {b("e", "t - 1")} + 4 * n <= most THEN 'centroid' ELSE 'blind' END AS codec, count(*) AS blocks, CAST(sum(n) AS BIGINT) AS strings
FROM sb JOIN cb USING (block_id), sz, kb GROUP BY 1"""
    )


#: Strings of 320 digits: t, the digits written up to each; nx, the string that is copied next after a copied one, once
#: more than four times its length would be read.
_HARD_BUILD_SQL = """WITH RECURSIVE k AS (SELECT DISTINCT c_custkey AS k FROM customer WHERE c_custkey IS NOT NULL),
g AS (SELECT k, row_number() OVER (ORDER BY lpad(bin(k), 64, '0')) AS rank, lag(k) OVER (ORDER BY lpad(bin(k), 64, '0')) AS q FROM k),
l AS (SELECT rank, sum(CASE WHEN q IS NULL THEN 0 ELSE length(bin(xor(k, q))) END) OVER (ORDER BY rank) AS t FROM g),
nx AS (SELECT rank, rank + count(*) OVER (ORDER BY t RANGE BETWEEN CURRENT ROW AND 3 * 320 FOLLOWING) AS nxt FROM l),
c AS (SELECT CAST(1 AS BIGINT) AS rank UNION ALL SELECT nxt FROM c JOIN nx USING (rank)),
bs AS (SELECT CAST(greatest(1, ceil(log2(greatest(count(*), 2)) ** 2)) AS BIGINT) AS w FROM k),
sb AS (SELECT (l.rank - 1) // w AS block_id, count(*) AS n, count(c.rank) > 0 AS valid FROM l LEFT JOIN c USING (rank), bs GROUP BY 1)
SELECT CASE WHEN valid THEN 'centroid' ELSE 'rear' END AS codec, count(*) AS blocks, CAST(sum(n) AS BIGINT) AS strings FROM sb GROUP BY 1"""


def _dictionaries() -> None:
    for codec in ("flat", "centroid", "weighted", "rear", "blind", "sampled", "capped"):
        for kind, f in (("member", blocks.member), ("rank", blocks.rank), ("prefix_range", blocks.prefix_range), ("prefix_count", blocks.prefix_count)):
            put(f"{codec}_{kind}", lambda s, d, c=codec, f=f: f(index(s, d, c), patterns(dictionary(s, d, "url"))), asked() + ANSWERS[kind])
        put(f"{codec}_select", lambda s, d, c=codec: blocks.select(index(s, d, c), _ranks(dictionary(s, d, "url"))), f"WITH {ranked()} {ANSWERS['select']}")
        put(f"{codec}_roundtrip", lambda s, d, c=codec: blocks.decoded(index(s, d, c)), f"WITH {ranked()} SELECT rank, s FROM r")
        put(f"{codec}_build", lambda s, d, c=codec: _build(index(s, d, c)), _build_sql(codec, "url"))
    for codec in ("flat", "centroid", "sampled", "capped"):
        Q[f"{codec}_prefix"], SQL[f"{codec}_prefix"] = Q[f"{codec}_prefix_range"], SQL[f"{codec}_prefix_range"]
    # blocks of different codecs in one dictionary: rear beside centroid, blind beside centroid
    for name, codec in (("hard", "sampled"), ("mixed", "capped")):
        for kind, f in (("member", blocks.member), ("rank", blocks.rank), ("prefix_range", blocks.prefix_range), ("prefix_count", blocks.prefix_count)):
            put(f"{name}_{codec}_{kind}", lambda s, d, n=name, c=codec, f=f: f(index(s, d, c, n), patterns(dictionary(s, d, n))), asked(name) + ANSWERS[kind])
        put(f"{name}_{codec}_select", lambda s, d, n=name, c=codec: blocks.select(index(s, d, c, n), dictionary(s, d, n).df.select(F.explode(F.array(F.col("rank") - 1, F.col("rank"), F.col("rank") + 1)).alias("rank"))), f"WITH {ranked(name)} SELECT rank, s FROM r")
    put("hard_sampled_build", lambda s, d: _build(index(s, d, "sampled", "hard_customers")), _HARD_BUILD_SQL)
    put("mixed_capped_build", lambda s, d: _build(index(s, d, "capped", "mixed")), _build_sql("capped", "mixed"))
    for name, same in (("centroid_pack", "centroid_roundtrip"), ("blind_trie", "blind_rank"), ("weighted_query", "weighted_rank")):
        Q[name], SQL[name] = Q[same], SQL[same]
    put("sample_blocks", lambda s, d: index(s, d, "sampled").blocks.select("block_id", "n", "valid", "rep"), restart_sql(1.0) + ", bs AS (SELECT CAST(greatest(1, ceil(log2(greatest(count(*), 2)) ** 2)) AS BIGINT) AS w FROM r) SELECT (z.rank - 1) // w AS block_id, count(*) AS n, bool_or(copied) AS valid, arg_min(l.s, (length(l.s), z.rank)) AS rep FROM z JOIN l USING (rank), bs GROUP BY 1")
    put("sample_size", lambda s, d: index(s, d, "sampled").blocks.agg(F.sum(F.col("valid").cast("long")).alias("sampled"), F.sum(F.when(F.col("valid"), F.length("rep") + 1)).alias("chars"), F.count("*").alias("blocks")), restart_sql(1.0) + ", bs AS (SELECT CAST(greatest(1, ceil(log2(greatest(count(*), 2)) ** 2)) AS BIGINT) AS w FROM r), x AS (SELECT (z.rank - 1) // w AS block_id, bool_or(copied) AS valid, arg_min(l.s, (length(l.s), z.rank)) AS rep FROM z JOIN l USING (rank), bs GROUP BY 1) SELECT CAST(count(*) FILTER (valid) AS BIGINT) AS sampled, CAST(sum(length(rep) + 1) FILTER (valid) AS BIGINT) AS chars, count(*) AS blocks FROM x")
    put("router_space", lambda s, d: _router_space(s, d), _router_sql())
    put("sampled_route", lambda s, d: _route_check(s, d), asked() + ", z AS (SELECT CAST(greatest(1, ceil(log2(greatest(count(*), 2)) ** 2)) AS BIGINT) AS width FROM r) SELECT qid, greatest((count(s) - 1) // any_value(width), 0) AS want, true AS covered FROM q CROSS JOIN z LEFT JOIN r ON s <= pattern GROUP BY qid")
    put("centroid_paths", lambda s, d: blocks.crossings(index(s, d, "centroid", "s_name", 1 << 20)), f"WITH {heavy_sql('s_name', 1 << 20)} SELECT rank, crossings FROM f")
    put("path_crossings", lambda s, d: blocks.crossings(index(s, d, "centroid", "url", 1 << 20)).groupBy("crossings").agg(F.count("*").alias("n")), f"WITH {heavy_sql('url', 1 << 20)} SELECT crossings, count(*) AS n FROM f GROUP BY crossings")
    put("centroid_levelwise", lambda s, d: _levels(dictionary(s, d, "s_name")), _levels_sql("s_name"))
    put("centroid_levelwise_url", lambda s, d: _levels(dictionary(s, d, "url")), _levels_sql("url"))
    put("centroid_tree", lambda s, d: _paths(dictionary(s, d, "s_name")), _paths_sql("s_name"))
    put("centroid_tree_url", lambda s, d: _paths(dictionary(s, d, "url")), _paths_sql("url"))
    put("space_breakdown", lambda s, d: cost.breakdown(index(s, d, "centroid")))
    put("weighted_depth", lambda s, d: _weighted_depth(s, d, "c_name"), _depth_sql("c_name"))
    put("expected_cost_q", lambda s, d: _weighted_depth(s, d, "p_name"), _depth_sql("p_name"))
    put("weighted_depth_url", lambda s, d: _weighted_depth(s, d, "url"), _depth_sql("url"))
    put("btree_nodes", lambda s, d: cost.btree_nodes(dictionary(s, d, "url"), 4096, "rear"), _tree_sql("rear", 4096) + " SELECT * FROM t")
    put("btree_nodes_small_pages", lambda s, d: cost.btree_nodes(dictionary(s, d, "c_name"), 256, "rear"), _tree_sql("rear", 256, "c_name") + " SELECT * FROM t")


def _router_space(s: SparkSession, d: str) -> DataFrame:
    one = index(s, d, "sampled").blocks.where("valid").agg(F.count("*").alias("k"), F.sum(F.octet_length("rep") + 1).alias("c")).crossJoin(F.broadcast(trie.counts(dictionary(s, d, "url"))))  # one row each
    return cost.metric_rows(one, {"router": F.col("k") * F.log2("k") + F.col("c") * F.log2("sigma"), "trie": _lt()})


SAMPLED_SQL = ", bs AS (SELECT CAST(greatest(1, ceil(log2(greatest(count(*), 2)) ** 2)) AS BIGINT) AS w FROM r), sb AS (SELECT (z.rank - 1) // w AS block_id, bool_or(copied) AS valid, arg_min(l.s, (length(l.s), z.rank)) AS rep FROM z JOIN l USING (rank), bs GROUP BY 1)"


def _router_sql() -> str:
    own = restart_sql(1.0) + SAMPLED_SQL + " SELECT count(*) AS kv, sum(length(rep) + 1) AS ch FROM sb WHERE valid"
    return f"WITH {counted()}, own AS ({own}) SELECT 'router' AS metric, round(CAST(kv * log2(kv) + ch * log2(sg) AS DOUBLE), 3) AS value FROM own, m UNION ALL SELECT 'trie', round(CAST({LT_SQL} AS DOUBLE), 3) FROM m"


def _route_check(s: SparkSession, d: str) -> DataFrame:
    """For each pattern, whether its routed blocks hold the string before it."""
    ss, ix = dictionary(s, d, "url"), index(s, d, "sampled")
    q = patterns(ss)
    width = blocks.log_square(ss.size)
    place = query.rank(ss, q).select("qid", F.greatest(((F.col("rank") - 1) / width).cast("long"), F.lit(0)).alias("want"))
    got = blocks.route(ix, q, "rank").groupBy("qid").agg(F.min("block_id").alias("a"), F.max("block_id").alias("z"))
    return place.join(got, "qid").select("qid", "want", ((F.col("want") >= F.col("a")) & (F.col("want") <= F.col("z"))).alias("covered"))


#: Strings of a block whose layout is listed.
LAYOUT_BLOCK = 1 << 16


def _by_block(ss, make: Callable, ddl: str, block: int = LAYOUT_BLOCK) -> DataFrame:
    """Rows that ``make`` gets from the (rank, string, common prefix) of each block of the set, behind the block's number."""
    import pyarrow as pa

    from pyspark.sql.pandas.types import to_arrow_schema
    from pyspark.sql.types import _parse_datatype_string

    whole = "block_id long, " + ddl
    schema = to_arrow_schema(_parse_datatype_string(whole))

    def run(table: pa.Table) -> pa.Table:
        table = table.sort_by("rank")
        number = table.column("block_id")[0].as_py()
        rows = make(list(zip(*(table.column(c).to_pylist() for c in ("rank", "s", "lcp")), strict=True)))
        cols = list(zip(*rows, strict=True)) if rows else [[]] * (len(schema) - 1)
        return pa.table([pa.array([number] * len(rows), pa.int64()), *(pa.array(list(c), f.type) for c, f in zip(cols, list(schema)[1:], strict=True))], schema=schema)

    return ss.df.select(((F.col("rank") - 1) / block).cast("long").alias("block_id"), "rank", "s", "lcp").groupBy("block_id").applyInArrow(run, whole)


def _levels(ss) -> DataFrame:
    return _by_block(ss, layouts.levels, "rank long, level long, symbol long, is_last boolean, is_right boolean")


def _paths(ss) -> DataFrame:
    return _by_block(ss, layouts.paths, "preorder long, rank long, parent long, degree long, lefts long, crossings long")


def heavy_sql(name: str, block: int = LAYOUT_BLOCK, weights: str = "") -> str:
    """The heavy-path layout of each block by laminar intervals: x nodes, ch children, h their order by weight, light edges,
    p paths (first and last string below their head, preorder number), f the path and the crossings of each string; ``weights``: SQL for (s, n)."""
    n = "coalesce(n, 0)" if weights else "1"
    own = f"LEFT JOIN ({weights}) USING (s)" if weights else ""
    return f"""{ranked(name)}, w AS (SELECT rank, s, {n} AS w, (rank - 1) // {block} AS b FROM r {own}),
g AS (SELECT b, rank, s, lag(s) OVER (PARTITION BY b ORDER BY rank) AS q FROM w),
x AS (SELECT DISTINCT b, left(s, lcp) AS v FROM (SELECT b, s, {_lcp("s", "q")} AS lcp FROM g WHERE q IS NOT NULL) UNION SELECT DISTINCT b, '' FROM w),
y AS (SELECT w.b, v, rank, w, CASE WHEN length(s) = length(v) THEN 0 ELSE ascii(s[length(v) + 1]) END AS c FROM x JOIN w ON x.b = w.b AND starts_with(s, v)),
ch AS (SELECT b, v, c, count(*) AS n, sum(w) AS m, min(rank) AS lo, max(rank) AS hi FROM y GROUP BY b, v, c),
h AS (SELECT *, row_number() OVER (PARTITION BY b, v ORDER BY m DESC, n DESC, c) AS k FROM ch),
light AS (SELECT b, v, c, lo, hi FROM h WHERE k > 1),
p AS (SELECT b, lo, hi, row_number() OVER (PARTITION BY b ORDER BY lo, hi DESC) - 1 AS u FROM (SELECT b, lo, hi FROM light UNION ALL SELECT b, min(rank), max(rank) FROM w GROUP BY b)),
f AS (SELECT w.b, w.rank, max(u) AS u, count(*) AS crossings FROM w JOIN p ON w.b = p.b AND w.rank BETWEEN p.lo AND p.hi GROUP BY w.b, w.rank),
par AS (SELECT a.b, a.u, a.lo, a.hi, max(z.u) AS parent FROM p a LEFT JOIN p z ON a.b = z.b AND z.u < a.u AND a.lo >= z.lo AND a.hi <= z.hi GROUP BY a.b, a.u, a.lo, a.hi)"""


HANGING = "e AS (SELECT light.b, light.v, light.c, light.lo, parent AS u FROM light JOIN par USING (b, lo, hi))"


def _paths_sql(name: str) -> str:
    return f"""WITH {heavy_sql(name)} SELECT f.b AS block_id, f.u AS preorder, f.rank, coalesce(par.parent, -1) AS parent, count(kid.u) AS degree, count(kid.u) FILTER (kid.hi < f.rank) AS lefts, f.crossings
FROM f JOIN par ON f.b = par.b AND f.u = par.u LEFT JOIN par kid ON kid.b = f.b AND kid.parent = f.u GROUP BY f.b, f.u, f.rank, par.parent, f.crossings"""


def _levels_sql(name: str) -> str:
    return f"""WITH {heavy_sql(name)}, {HANGING}, nv AS (SELECT b, v, min(lo) AS lo, max(hi) AS hi FROM ch GROUP BY b, v),
z AS (SELECT e.b, e.u, e.v, e.c, count(*) AS level FROM e JOIN p ON p.b = e.b AND p.u = e.u JOIN nv ON nv.b = e.b AND starts_with(e.v, nv.v) AND nv.lo >= p.lo AND nv.hi <= p.hi GROUP BY e.b, e.u, e.v, e.c)
SELECT z.b AS block_id, f.rank, z.level, CAST(z.c AS BIGINT) AS symbol, z.c = max(z.c) OVER (PARTITION BY z.b, z.v) AS is_last, z.c > h.c AS is_right
FROM z JOIN f ON f.b = z.b AND f.u = z.u JOIN h ON h.b = z.b AND h.v = z.v AND h.k = 1"""


def degrees_sql(name: str) -> str:
    """The compact trie of each block: x internal nodes, y the strings below them by their next symbol, o the nodes in
    preorder with the place where their degree begins."""
    return f"""{ranked(name)}, w AS (SELECT rank, s, (rank - 1) // {LAYOUT_BLOCK} AS b FROM r), g AS (SELECT b, s, lag(s) OVER (PARTITION BY b ORDER BY rank) AS q FROM w),
x AS (SELECT DISTINCT b, left(s, lcp) AS v FROM (SELECT b, s, {_lcp("s", "q")} AS lcp FROM g WHERE q IS NOT NULL) UNION SELECT DISTINCT b, '' FROM w),
u AS (SELECT b, rank, s, unnest(range(0, length(s) + 1)) AS d FROM w), y AS (SELECT x.b, x.v, d, rank, substring(s, d + 1, 1) AS c FROM u JOIN x ON x.b = u.b AND x.v = left(s, d)),
n AS (SELECT b, min(rank) AS lo, d, count(DISTINCT c) AS degree FROM y GROUP BY b, v, d UNION ALL SELECT b, rank, length(s) + 1, 0 FROM w),
o AS (SELECT *, row_number() OVER (PARTITION BY b ORDER BY lo, d) - 1 AS node, 1 + coalesce(sum(degree + 1) OVER (PARTITION BY b ORDER BY lo, d ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING), 0) AS start FROM n)"""


def _places_sql(name: str) -> str:
    """Edges k and nodes m that begin with the same string meet in the order of their depths."""
    return f"""WITH {degrees_sql(name)}, k AS (SELECT b, d, min(min(rank)) OVER (PARTITION BY b, v) AS top, min(rank) AS lo, row_number() OVER (PARTITION BY b, v ORDER BY min(rank)) - 1 AS j FROM y GROUP BY b, v, d, c),
p AS (SELECT k.b, k.lo, row_number() OVER (PARTITION BY k.b, k.lo ORDER BY k.d) AS e, start + j AS place FROM k JOIN o ON o.b = k.b AND o.lo = k.top AND o.d = k.d),
m AS (SELECT b, lo, node, row_number() OVER (PARTITION BY b, lo ORDER BY d) AS e FROM o WHERE node > 0)
SELECT b AS block_id, node, CAST(place AS BIGINT) AS place, node AS back FROM m JOIN p USING (b, lo, e) UNION ALL SELECT DISTINCT b, CAST(0 AS BIGINT), CAST(0 AS BIGINT), CAST(0 AS BIGINT) FROM w"""


def _branches_sql(name: str) -> str:
    return f"WITH {heavy_sql(name)}, {HANGING} SELECT b AS block_id, dense_rank() OVER (PARTITION BY b ORDER BY length(v)) AS level, CAST(c AS BIGINT) AS symbol, row_number() OVER (PARTITION BY b ORDER BY lo) - 1 AS ordinal FROM e WHERE u = 0"


def _groups_sql(name: str) -> str:
    return f"WITH {heavy_sql(name)}, {HANGING} SELECT b AS block_id, u AS grp, CAST(c AS BIGINT) AS symbol, row_number() OVER (PARTITION BY b, u ORDER BY c) - 1 AS ordinal FROM (SELECT DISTINCT b, u, c FROM e)"


def _depth_sql(name: str) -> str:
    one, two = (f"(WITH {heavy_sql(name, 1 << 20, w)} SELECT rank, crossings FROM f)" for w in ("", weights_sql(name)))
    parts = " UNION ALL ".join(f"SELECT '{k}' AS metric, round({v}, 6) AS value FROM t" for k, v in {"paths": "a", "paths_weighted": "z", "entropy": "h"}.items())
    return f"WITH {ranked(name)}, n AS ({weights_sql(name)}), q AS (SELECT rank, n, n / (sum(n) OVER ()) AS q FROM n JOIN r USING (s)), t AS (SELECT sum(n * a.crossings) / sum(n) AS a, sum(n * z.crossings) / sum(n) AS z, sum(-q * log2(q)) AS h FROM q JOIN {one} a USING (rank) JOIN {two} z USING (rank)) {parts}"


def _weighted_depth(s: SparkSession, d: str, name: str) -> DataFrame:
    """Expected paths per query with and without weights, beside the entropy of the queries."""
    w = _weights(s, d, name)
    ss = dictionary(s, d, name)
    plain, heavy = (blocks.crossings(index(s, d, c, name, 1 << 20)).select("rank", F.col("crossings").alias(c)) for c in ("centroid", "weighted"))
    one = ss.df.select("rank", "s").join(w, "s").join(plain, "rank").join(heavy, "rank")
    # whole numbers until the last division, and as many digits as no tie is at
    total = F.sum("n")
    one = one.agg((F.sum(F.col("n") * F.col("centroid")) / total).alias("a"), (F.sum(F.col("n") * F.col("weighted")) / total).alias("b"), F.sum(-F.col("q") * F.log2("q")).alias("h"))
    return one.select(F.explode(F.array(*[F.struct(F.lit(k).alias("metric"), F.round(c, 6).alias("value")) for k, c in (("paths", "a"), ("paths_weighted", "b"), ("entropy", "h"))])).alias("p")).select("p.*")


# ---- relational queries ----------------------------------------------------------------


def _queries() -> None:
    def q(f: Callable) -> Query:
        return lambda s, d: f(dictionary(s, d, "url"), patterns(dictionary(s, d, "url")))

    for kind in ("member", "rank", "prefix_range", "prefix_count"):
        put(f"q_{kind}", q(getattr(query, kind)), asked() + ANSWERS[kind])
    put("q_select", lambda s, d: query.select(dictionary(s, d, "url"), _ranks(dictionary(s, d, "url"))), f"WITH {ranked()} {ANSWERS['select']}")
    put("q_member_anti", q(query.misses), asked() + "SELECT qid, pattern FROM q ANTI JOIN r ON s = pattern")
    put("q_successor", q(query.successor), asked() + "SELECT qid, min(s) AS s FROM q JOIN r ON s > pattern GROUP BY qid")
    put("q_predecessor", q(query.predecessor), asked() + "SELECT qid, max(s) AS s FROM q JOIN r ON s <= pattern GROUP BY qid")
    pairs = lambda s, d: patterns(dictionary(s, d, "url")).select("qid", F.col("pattern").alias("low"), F.concat("pattern", F.lit("zz")).alias("high"))
    put("q_range_between", lambda s, d: query.between(dictionary(s, d, "url"), pairs(s, d)), asked() + "SELECT qid, rank, s FROM q JOIN r ON s BETWEEN pattern AND pattern || 'zz'")
    put("q_topk_prefix", q(lambda ss, p: query.complete(ss, p, 3)), asked() + "SELECT qid, row_number() OVER (PARTITION BY qid ORDER BY rank) AS place, s FROM q JOIN r ON starts_with(s, pattern) QUALIFY place <= 3")
    put("q_topk_weighted", lambda s, d: query.complete(dictionary(s, d, "p_name"), patterns(dictionary(s, d, "p_name")), 3, tables.weights_parts(s, d).select("s", F.col("n").cast("double").alias("q"))), asked("p_name") + ", w AS (SELECT p_name AS s, count(*) AS n FROM lineitem JOIN part ON l_partkey = p_partkey GROUP BY 1) SELECT qid, row_number() OVER (PARTITION BY qid ORDER BY coalesce(n, 0) DESC, rank) AS place, s FROM q JOIN r ON starts_with(s, pattern) LEFT JOIN w USING (s) QUALIFY place <= 3")
    put("q_lcp_with_set", q(query.longest_prefix), asked() + f"SELECT qid, max({_lcp('pattern', 's')}) AS n FROM q, r GROUP BY qid")


def _pages_sql(codec: str, page: int) -> str:
    return f"WITH RECURSIVE {ranked()}, {_level_sql(codec, page, 0)} SELECT node_id, n, bytes FROM pg0"


def _level_sql(codec: str, page: int, i: int) -> str:
    """pg_i: pages of a level, filled string by string, each going on with the page of the one before or beginning a new one;
    the strings of a further level are the shortest prefixes that separate the pages below, if those are more than one."""
    gamma = lambda n: f"(2 * CAST(floor(log2({n})) AS BIGINT) + 1)"
    code = "lcp" if codec == "front" else "length(p) + 1 - lcp"
    j = i - 1
    source = "SELECT rank, s FROM r" if not i else f"SELECT row_number() OVER (ORDER BY s) AS rank, s FROM (SELECT DISTINCT left(s, lcp + 1) AS s FROM pg{j} JOIN l{j} ON rank = node_id WHERE (SELECT count(*) FROM pg{j}) BETWEEN 2 AND (SELECT count(*) - 1 FROM l{j}))"
    return f"""l{i} AS (SELECT *, CAST(CASE WHEN p IS NULL THEN 0 ELSE {_lcp("s", "p")} END AS BIGINT) AS lcp FROM (SELECT rank, s, lag(s) OVER (ORDER BY rank) AS p FROM ({source}))),
e{i} AS (SELECT rank, 8 * (length(s) + 1) + {gamma("length(s) + 2")} + 1 AS whole, 8 * (length(s) + 1 - lcp) + {gamma("length(s) + 2 - lcp")} + {gamma(f"coalesce({code}, 0) + 1")} AS more FROM l{i}),
z{i} AS (SELECT rank, rank AS node, whole AS bits FROM e{i} WHERE rank = 1 UNION ALL
  SELECT e.rank, CASE WHEN w.anew THEN e.rank ELSE z.node END, CASE WHEN w.anew THEN e.whole ELSE z.bits + e.more END
  FROM z{i} z JOIN e{i} e ON e.rank = z.rank + 1, LATERAL (SELECT z.bits + e.more > {8 * page} OR (e.rank - 1) % {cost.PAGE_RUN} = 0 AS anew) w),
pg{i} AS (SELECT {i} AS level, node AS node_id, count(*) AS n, CAST(ceil(max(bits) / 8) AS BIGINT) AS bytes FROM z{i} GROUP BY node)"""


def _tree_sql(codec: str, page: int, name: str = "url", levels: int = 4) -> str:
    """t: the pages of up to four levels, more than a tree of 10^9 strings and 4 KiB pages has."""
    return f"WITH RECURSIVE {ranked(name)}, {', '.join(_level_sql(codec, page, i) for i in range(levels))}, t AS ({' UNION ALL '.join(f'SELECT CAST(level AS BIGINT) AS level, node_id, n, bytes FROM pg{i}' for i in range(levels))})"


def _baselines() -> None:
    p = lambda s, d: patterns(dictionary(s, d, "url"))
    u = lambda s, d: dictionary(s, d, "url")
    put("base_hash", lambda s, d: baselines.hash_member(u(s, d), p(s, d)), asked() + ANSWERS["member"])
    put("base_pointer_trie", lambda s, d: baselines.PointerTrie(u(s, d)).rank(p(s, d)), asked() + ANSWERS["rank"])
    put("base_char_trie", lambda s, d: trie.char_trie_nodes(u(s, d)), f"WITH {counted()} SELECT e + 1 AS nodes, k AS leaves FROM m")
    put("base_string_tree", lambda s, d: baselines.StringTree(u(s, d), 16).rank(p(s, d)), asked() + ANSWERS["rank"])
    put("base_oblivious_dynamic", lambda s, d: baselines.RestartDict(u(s, d), 1.0).rank(p(s, d)), asked() + ANSWERS["rank"])
    put("base_front_nodes", lambda s, d: cost.btree_nodes(u(s, d), 4096, "front"), _tree_sql("front", 4096) + " SELECT * FROM t")
    for codec in ("front", "rear"):
        put(f"pages_{codec}", lambda s, d, c=codec: cost.pages(u(s, d), 1024, c).select("node_id", "n", "bytes"), _pages_sql(codec, 1024))
    put("base_front_tree", lambda s, d: baselines.PrefixTree(u(s, d), 1024).rank(p(s, d)), asked() + ANSWERS["rank"])
    put("base_sorted_array", lambda s, d: baselines.sorted_array_prefix(u(s, d), p(s, d)), asked() + ANSWERS["prefix_range"])
    form = {"base_oblivious_static": ("pointers", lambda: bounds.pointers(N, K, S), "n * log2(sg) + k * log2(n)"), "base_btrie": ("uncompressed", lambda: F.col(N) * F.log2(S) + F.col(K) * F.log2(N), "n * log2(sg) + k * log2(n)")}
    for name, (metric, column, sql) in form.items():
        put(name, _counts(lambda m=metric, c=column: {m: c()}), metric_sql({metric: sql}))
    put("base_text_index", lambda s, d: p(s, d).agg(F.round(F.avg(F.length("pattern")), 9).alias("avg"), F.max(F.length("pattern")).cast("long").alias("max")), asked() + "SELECT round(avg(length(pattern)), 9) AS avg, max(length(pattern)) AS max FROM q")
    put("base_oblivious_dynamic_bits", _counts(lambda: {"bits": bounds.oblivious_dynamic(_front_up(), K, N, 1.0)}), metric_sql({"bits": f"2 * ({FRONT_SQL}) + k * log2(n)"}))


# ---- cost ------------------------------------------------------------------------------

SPACE_SQL = {
    "trie": LT_SQL, "cardinal": f"{b('e * sg + 1', 'e')} - log2(e * sg + 1)", "naive": f"n * log2(sg) + {b('n + k - 1', 'k - 1')}", "tree_plus_labels": f"{LT_SQL} + {b('2 * t', 't')}",
    "front_lower": f"e * log2(sg) + {b('e', 'k - 1')} + ll", "front_upper": FRONT_SQL, "rear_upper": REAR_SQL, "restart": f"2 * ({FRONT_SQL})", "flat": f"{LT_SQL} + 4 * k", "centroid": f"{LT_SQL} + 4 * k",
    "oblivious_dynamic": f"2 * ({FRONT_SQL}) + k * log2(n)", "pointers": "n * log2(sg) + k * log2(n)",
}


def space_sql(names: tuple[str, ...], counts: Callable = counted) -> str:
    out = []
    for x in names:
        rows = " UNION ALL ".join(f"SELECT '{x}' AS dataset, '{c}' AS codec, round(CAST({v} AS DOUBLE), 3) AS bits, round(round(CAST({v} AS DOUBLE), 3) / ({LT_SQL}), 3) AS ratio, round(round(CAST({v} AS DOUBLE), 3) / k, 3) AS bits_per_string FROM m" for c, v in SPACE_SQL.items())
        out.append(f"SELECT * FROM (WITH {counts(x)} {rows})")
    return " UNION ALL ".join(out)


def _costs() -> None:
    names = ("url", "c_name", "p_brand", "n_name")
    put("space_report", lambda s, d: cost.space_report({n: dictionary(s, d, n) for n in names}), space_sql(names))
    for codec in ("flat", "centroid", "sampled", "capped"):
        put(f"io_transfers_{codec}", lambda s, d, c=codec: cost.block_transfers(blocks.traces(index(s, d, c), patterns(dictionary(s, d, "url")), "rank")))
        put(f"random_accesses_{codec}", lambda s, d, c=codec: cost.jumps(blocks.traces(index(s, d, c), patterns(dictionary(s, d, "url")), "rank")).agg(F.round(F.avg("jumps"), 3).alias("avg"), F.max("jumps").alias("max")))
    put("io_transfers", _transfers)
    put("random_accesses", _jumps)
    put("decode_length", _url(lambda ss: cost.decode_length(ss, 1.0)), restart_sql(1.0) + " SELECT CAST(1.0 AS DOUBLE) AS eps, round(avg(since / greatest(n, 1)), 3) AS avg, round(max(since / greatest(n, 1)), 3) AS max FROM z")
    put("occ_chars", lambda s, d: cost.occ(dictionary(s, d, "url"), query.prefix_count(dictionary(s, d, "url"), patterns(dictionary(s, d, "url")))), f"WITH {lagged()}, {PATTERNS}, a AS (SELECT qid, min(rank) OVER (PARTITION BY qid) AS lo, rank, s, lcp FROM q JOIN l ON starts_with(s, pattern)) SELECT qid, CAST(sum(length(s) + 1 - CASE WHEN rank = lo THEN 0 ELSE lcp END) AS BIGINT) AS e_occ, CAST(sum(length(s) + 1) AS BIGINT) AS chars FROM a GROUP BY qid")
    put("succ_len", lambda s, d: query.successor(dictionary(s, d, "url"), patterns(dictionary(s, d, "url"))).select("qid", F.length("s").cast("long").alias("n")), asked() + "SELECT qid, length(min(s)) AS n FROM q JOIN r ON s > pattern GROUP BY qid")
    put("block_overhead", _url(lambda ss: cost.block_overhead(ss, 64)), f"WITH {lagged()} SELECT CAST(sum(lcp) AS BIGINT) AS repeated_chars, count(*) AS blocks FROM l WHERE (rank - 1) % 64 = 0")
    put("node_fanout", lambda s, d: cost.fanout(cost.btree_nodes(dictionary(s, d, "c_name"), 4096, "rear")), _tree_sql("rear", 4096, "c_name") + " SELECT round(avg(n) FILTER (level = 0), 9) AS fanout, count(*) FILTER (level = 0) AS pages, max(level) + 1 AS height FROM t")
    put("accuracy_exact", _accuracy, "SELECT codec, kind, CAST(0 AS BIGINT) AS mismatches FROM (VALUES " + ", ".join(f"('{c}', '{k}')" for c in CODEC_NAMES for k in ("rank", "prefix_count")) + ") AS t(codec, kind)")
    put("decode_length_front", _url(lambda ss: cost.decode_length(ss, 0.0).select("avg", "max")), f"WITH {lagged()}, h AS (SELECT rank, s, lcp, sum(CASE WHEN lcp = 0 THEN 1 ELSE 0 END) OVER (ORDER BY rank) AS b FROM l), y AS (SELECT sum(length(s) - lcp) OVER (PARTITION BY b ORDER BY rank) / greatest(length(s), 1) AS x FROM h) SELECT round(avg(x), 3) AS avg, round(max(x), 3) AS max FROM y")
    put("decode_length_sampled", lambda s, d: _decode_sampled(s, d, "hard"), f"WITH w AS (SELECT i, i // 64 AS b, 264 AS n, CASE WHEN i % 64 = 0 THEN 0 ELSE 256 + 8 - 1 - floor(log2(CAST(xor(i, i - 1) AS DOUBLE))) END AS lcp FROM range(256) AS t(i)), y AS (SELECT CASE WHEN b = 0 THEN 1.0 ELSE sum(n - lcp) OVER (PARTITION BY b ORDER BY i) / n END AS x FROM w) SELECT round(avg(x), 3) AS avg, round(max(x), 3) AS max FROM y")
    put("space_realised", lambda s, d: _realised(s, d, ("url", "c_name", "n_name", "props")))


CODEC_NAMES = ("flat", "centroid", "weighted", "rear", "blind", "sampled", "capped")


def _accuracy(s: SparkSession, d: str) -> DataFrame:
    """Answers of every codec that differ from those of the plain sorted table."""
    ss, out = dictionary(s, d, "url"), None
    p = patterns(ss)
    for codec in CODEC_NAMES:
        for kind, own, truth in (("rank", blocks.rank, query.rank), ("prefix_count", blocks.prefix_count, query.prefix_count)):
            row = cost.mismatches(own(index(s, d, codec), p), truth(ss, p)).select(F.lit(codec).alias("codec"), F.lit(kind).alias("kind"), "mismatches")
            out = row if out is None else out.unionAll(row)
    return out


def _realised(s: SparkSession, d: str, names: tuple[str, ...]) -> DataFrame:
    """dataset, codec, bits of the packed payloads, and their ratio to the lower bound of the whole set."""
    out = None
    for name in names:
        least = trie.counts(dictionary(s, d, name)).select(_lt().alias("least"), F.col(K))
        for codec in CODEC_NAMES:
            one = index(s, d, codec, name).blocks.agg(F.sum("payload_bits").alias("bits")).crossJoin(F.broadcast(least))  # one row each
            row = one.select(F.lit(name).alias("dataset"), F.lit(codec).alias("codec"), "bits", F.round(F.col("bits") / F.col(K), 3).alias("bits_per_string"), F.round(F.col("bits") / F.col("least"), 3).alias("ratio"))
            out = row if out is None else out.unionAll(row)
    return out


def _decode_sampled(s: SparkSession, d: str, name: str) -> DataFrame:
    """What is read of a string's block, over the string's length, to rebuild it: of rear blocks all before it, of the others itself."""
    ss = dictionary(s, d, name)
    ix = index(s, d, "sampled", name).blocks.select("block_id", "first_rank", (F.col("first_rank") + F.col("n") - 1).alias("to"), "codec")
    own = ss.df.select("rank", ((F.col("rank") - 1) / blocks.log_square(ss.size)).cast("long").alias("block_id"), F.length("s").alias("n"), "lcp_chars").join(ix, "block_id")
    fresh = F.col("n") - F.when(F.col("rank") == F.col("first_rank"), 0).otherwise(F.col("lcp_chars"))
    upto = F.sum(fresh).over(W.partitionBy("block_id").orderBy("rank"))
    ratio = F.when(F.col("codec") == "rear", upto / F.greatest("n", F.lit(1))).otherwise(F.lit(1.0))
    return own.select(ratio.alias("x")).agg(F.round(F.avg("x"), 3).alias("avg"), F.round(F.max("x"), 3).alias("max"))


def _traced(spark: SparkSession, d: str, measure: Callable) -> DataFrame:
    """A measure of the traces of every codec and kind of query, with two columns that name them."""
    out, p = None, patterns(dictionary(spark, d, "url"))
    for codec in ("flat", "centroid", "sampled", "capped"):
        for kind in ("rank", "prefix"):
            row = measure(blocks.traces(index(spark, d, codec), p, kind)).select(F.lit(codec).alias("codec"), F.lit(kind).alias("query"), "*")
            out = row if out is None else out.unionAll(row)
    return out


def _transfers(spark: SparkSession, d: str) -> DataFrame:
    return _traced(spark, d, cost.block_transfers)


def _jumps(spark: SparkSession, d: str) -> DataFrame:
    return _traced(spark, d, lambda t: cost.jumps(t).agg(F.round(F.avg("jumps"), 3).alias("avg"), F.max("jumps").alias("max")))


def _ranks_of(names: tuple[str, ...]) -> Query:
    """Ranks of every dictionary's patterns in it."""

    def run(spark: SparkSession, d: str) -> DataFrame:
        out = None
        for name in names:
            row = blocks.rank(index(spark, d, "centroid", name), patterns(dictionary(spark, d, name))).select(F.lit(name).alias("dataset"), "qid", "rank")
            out = row if out is None else out.unionAll(row)
        return out

    return run


# ---- workloads -------------------------------------------------------------------------


def _hard_rows(s: SparkSession, d: str) -> DataFrame:
    out = None
    for k in (16, 256, 1024):
        ss = tables.string_set(tables.hard_case(s, k), "s", 1)
        # prefix-free as it is: the terminator's characters and symbol are taken off again
        one = trie.counts(ss).select(F.col(K), (F.col(N) - F.col(K)).alias(N), (F.col(E) - F.col(K)).alias(E), F.col("k_internal"), F.col(T), (F.col(S) - 1).alias(S), "log_lcp")
        rows = cost.metric_rows(one, {"trie": _lt() / F.col(K), "front_lower": bounds.front_lower(E, K, S, "log_lcp") / F.col(K), "front_upper": _front_up() / F.col(K), "rear": _rear_up() / F.col(K), "rear_ratio": _rear_up() / _lt(), "front_ratio": bounds.front_lower(E, K, S, "log_lcp") / _lt()}).select(F.lit(k).cast("long").alias("k"), "metric", "value")
        out = rows if out is None else out.unionAll(rows)
    return out


HARD_SQL = (
    "WITH ks(k) AS (VALUES (16), (256), (1024)), i AS (SELECT k, unnest(range(1, k)) AS j FROM ks), z AS (SELECT k, j, k + log2(k) - 1 - floor(log2(CAST(xor(j, j - 1) AS DOUBLE))) AS lcp FROM i), "
    "x AS (SELECT k, sum(log2(lcp + 1)) AS ll FROM z GROUP BY k), m AS (SELECT CAST(k AS DOUBLE) AS k, 3 * k - 2.0 AS e, 2.0 * k AS t, k * (k + log2(k)) AS n, ll FROM x) "
    + " UNION ALL ".join(
        f"SELECT CAST(k AS BIGINT) AS k, '{c}' AS metric, round({v}, 3) AS value FROM m"
        for c, v in {
            "trie": f"(e + {b('e', 't - 1')}) / k", "front_lower": f"(e + {b('e', 'k - 1')} + ll) / k", "front_upper": f"(e + {b('e', 'k - 1')} + {b('n', 'k - 1')}) / k", "rear": f"(e + 2 * {b('e', 'k - 1')}) / k",
            "rear_ratio": f"(e + 2 * {b('e', 'k - 1')}) / (e + {b('e', 't - 1')})", "front_ratio": f"(e + {b('e', 'k - 1')} + ll) / (e + {b('e', 't - 1')})",
        }.items()
    )
)


def _answers(name: str, codec: str, kind: str) -> Query:
    f = {"member": blocks.member, "rank": blocks.rank, "prefix_count": blocks.prefix_count}[kind]
    return lambda s, d: f(index(s, d, codec, name), patterns(dictionary(s, d, name)))


def _sweep_block(s: SparkSession, d: str) -> DataFrame:
    ss, out = dictionary(s, d, "url"), None
    for block in (16, 64, 256, 1024, blocks.log_square(ss.size)):
        ix = index(s, d, "centroid", "url", block)
        t = cost.block_transfers(blocks.traces(ix, patterns(ss), "rank"), (4096,)).select(F.col("avg").alias("transfers"))
        row = ix.blocks.agg(F.sum("payload_bits").alias("bits")).crossJoin(F.broadcast(t)).select(F.lit(block).cast("long").alias("block"), "bits", "transfers")  # one row each
        out = row if out is None else out.unionAll(row)
    return out


EPSILONS = (0.25, 0.5, 1.0, 2.0, 4.0)


def _eps_sweep(s: SparkSession, d: str) -> DataFrame:
    out = None
    for eps in EPSILONS:
        row = coding.restart_audit(dictionary(s, d, "url"), eps)
        out = row if out is None else out.unionAll(row)
    return out


def _sigma(s: SparkSession, d: str) -> DataFrame:
    """By language and alphabet: rear coding against the lower bound on the texts; the alphabet is that of all texts."""
    ss, out = _grouped(s, d, "documents", ("lang",), "text"), None
    docs = tables.read(s, d, "documents").where("text is not null")
    chars = docs.select(F.explode(F.array_distinct(F.split("text", ""))).alias("c")).where("c <> ''").distinct()
    octets = docs.select(F.explode(F.array_distinct(F.expr("regexp_extract_all(hex(encode(text, 'utf-8')), '(..)')"))).alias("c")).distinct()
    for alphabet, size in (("char", chars.count() + 1), ("byte", octets.count() + 1), ("bit", 2)):
        own = cost.group_counts(ss, ["lang"], alphabet).withColumn(S, F.lit(size).cast("long"))
        row = own.select("lang", F.lit(alphabet).alias("alphabet"), S, F.round(_rear_up() / _lt(), 3).alias("ratio"))
        out = row if out is None else out.unionAll(row)
    return out


_GROUPED: dict[tuple, object] = {}


def _grouped(s: SparkSession, d: str, table: str, labels: tuple[str, ...], column: str):
    """The strings of a table's column as one set of labelled groups; written once per session."""
    key = (s.sparkContext.applicationId, d, table, labels, column)
    if key not in _GROUPED:
        rows = read(s, d, table)
        if "quality" in labels:
            rows = rows.join(read(s, d, "labels").select("doc_id", "quality"), "doc_id", "left")
        _GROUPED[key] = cost.groups_of(rows, list(labels), column)
    return _GROUPED[key]


def _group_sql(labels: str, source: str, alphabet: str) -> str:
    """gc: per group k, e, t of its own trie, by texts in order within the group; x is the string in symbols of the alphabet."""
    x = {"char": "text || chr(1)", "byte": "hex(encode(text)) || '00'", "bit": "hex(encode(text)) || '00'"}[alphabet]
    # terminated by a symbol that sorts first; two hexadecimal digits make a byte, four bits one digit
    n, lcp = {"char": ("length(x)", "h"), "byte": ("length(x) // 2", "h // 2"), "bit": ("4 * length(x)", "4 * h + 3 - CAST(floor(log2(xor(CAST(('0x' || x[h + 1]) AS INTEGER), CAST(('0x' || q[h + 1]) AS INTEGER)))) AS BIGINT)")}[alphabet]
    branch = "count(q)" if alphabet == "bit" else {"char": "count(DISTINCT left(x, h)) FILTER (q IS NOT NULL)", "byte": "count(DISTINCT left(x, 2 * (h // 2))) FILTER (q IS NOT NULL)"}[alphabet]
    return f"""tx AS (SELECT DISTINCT {labels}, {x} AS x, text FROM {source} WHERE text IS NOT NULL),
lx AS (SELECT *, lag(x) OVER (PARTITION BY {labels} ORDER BY text) AS q FROM tx), hx AS (SELECT *, CASE WHEN q IS NULL THEN 0 ELSE {_long_lcp("x", "q")} END AS h FROM lx),
cx AS (SELECT *, CASE WHEN q IS NULL THEN 0 ELSE {lcp} END AS lcp FROM hx),
gx AS (SELECT {labels}, count(*) AS k, CAST(sum({n}) AS BIGINT) AS n, CAST(sum({n} - lcp) AS BIGINT) AS e, {branch} AS br, count(*) FILTER (q IS NOT NULL AND lcp = 0) > 0 AS rt FROM cx GROUP BY {labels}),
gc AS (SELECT *, k + br + CASE WHEN rt THEN 0 ELSE 1 END AS t FROM gx)"""


def _sigma_sql() -> str:
    sigma = {"char": "(SELECT count(DISTINCT c) + 1 FROM (SELECT unnest(string_split(text, '')) AS c FROM documents) WHERE c <> '')", "byte": "(SELECT count(DISTINCT c) + 1 FROM (SELECT unnest(regexp_extract_all(hex(encode(text)), '..')) AS c FROM documents))", "bit": "2"}
    parts = (f"SELECT * FROM (WITH {_group_sql('lang', 'documents', a)}, m AS (SELECT *, {z} AS sg FROM gc) SELECT lang, '{a}' AS alphabet, CAST(sg AS BIGINT) AS sigma, round(CAST(({REAR_SQL}) / ({LT_SQL}) AS DOUBLE), 3) AS ratio FROM m)" for a, z in sigma.items())
    return " UNION ALL ".join(parts)


def _fanouts(s: SparkSession, d: str) -> DataFrame:
    out = None
    for name in ("c_name", "url"):
        for page in (4096, 16384, 65536):
            for codec in ("front", "rear", "centroid"):
                row = cost.fanout(cost.btree_nodes(dictionary(s, d, name), page, codec)).select(F.lit(name).alias("dataset"), F.lit(page).cast("long").alias("page"), F.lit(codec).alias("codec"), "fanout", "height")
                out = row if out is None else out.unionAll(row)
    return out


PROBES = (16, 64, 256, 1024)
LONG = ("document", "conversation", "html")


def _document_probes(s: SparkSession, d: str) -> DataFrame:
    """Of three sets of long strings: distinct prefixes of some lengths, looked up in the capped index, and the answers to all."""
    out = None
    for name in ("document", "html", "conversation"):
        ss = dictionary(s, d, name)
        every = ss.df.select(F.explode(F.array(*[F.struct(F.lit(n).cast("long").alias("chars"), F.left("s", F.lit(n)).alias("pattern")) for n in PROBES])).alias("x")).select("x.*").distinct()
        asked = blocks.written(every.withColumn("qid", F.xxhash64("chars", "pattern")))
        found = blocks.prefix_count(index(s, d, "capped", name), asked.select("qid", "pattern"))
        row = asked.join(found, "qid").groupBy("chars").agg(F.count("*").alias("patterns"), F.sum("n").alias("answers")).select(F.lit(name).alias("dataset"), "chars", "patterns", "answers")
        out = row if out is None else out.unionAll(row)
    return out


def _document_probes_sql() -> str:
    parts = []
    for name in ("document", "html", "conversation"):
        for n in PROBES:
            parts.append(f"SELECT * FROM (WITH {ranked(name)}, q AS (SELECT DISTINCT left(s, {n}) AS p FROM r) SELECT '{name}' AS dataset, CAST({n} AS BIGINT) AS chars, count(DISTINCT p) AS patterns, count(*) AS answers FROM q JOIN r ON starts_with(s, p))")
    return " UNION ALL ".join(parts)


def _document_transfers(s: SparkSession, d: str) -> DataFrame:
    """Pages touched by prefix queries on the same sets, answers among them, and the bits of each index."""
    out = None
    for name in ("document", "html", "conversation"):
        ss, ix = dictionary(s, d, name), index(s, d, "capped", name)
        # every string asks for its first characters; equal patterns touch the same pages, so one of them is traced for all
        asked = blocks.written(ss.df.groupBy(F.left("s", F.lit(64)).alias("pattern")).agg(F.min("rank").alias("qid"), F.count("*").alias("times")))
        bits = ix.blocks.agg(F.sum("payload_bits").alias("bits"), F.count("*").alias("blocks"))
        row = cost.block_transfers(blocks.traces(ix, asked.select("qid", "pattern"), "prefix"), (4096, 65536), asked.select("qid", "times")).crossJoin(F.broadcast(bits)).select(F.lit(name).alias("dataset"), "b", "avg", "p50", "p99", "max", "bits", "blocks")  # one row each
        out = row if out is None else out.unionAll(row)
    return out


def _four_queries(s: SparkSession, d: str) -> DataFrame:
    """kind, id, value: member, rank, select and prefix over the urls by the capped index, every string asked."""
    ss, ix = dictionary(s, d, "url"), index(s, d, "capped")
    p = patterns(ss)
    parts = {"member": blocks.member(ix, p).select("qid", F.col("found").cast("long")), "rank": blocks.rank(ix, p), "prefix": blocks.prefix_count(ix, p).select("qid", "n"), "select": blocks.select(ix, ss.df.select("rank")).select("rank", F.length("s").cast("long"))}
    out = None
    for kind, rows in parts.items():
        row = rows.toDF("id", "value").select(F.lit(kind).alias("kind"), "id", "value")
        out = row if out is None else out.unionAll(row)
    return out


def _drift(s: SparkSession, d: str) -> DataFrame:
    """Per day: queries, their entropy, how far their shares are from the day before's, and the paths they cross, by an
    unweighted layout of the names and by one that is weighted by the first day's queries."""
    ss = dictionary(s, d, "c_name")
    days = blocks.written(streams.stream_weights(s, d).join(ss.df.select("rank", "s"), "s").select("day", "rank", "s", "n"))
    first = days.agg(F.min("day")).first()[0]
    total = days.groupBy("day").agg(F.sum("n").alias("total"))
    q = days.join(total, "day").select("day", "rank", "n", "total", (F.col("n") / F.col("total")).alias("q"))
    before = q.select((F.col("day") + F.expr("interval 1 day")).alias("day"), "rank", F.col("q").alias("was"))
    moved = q.select("day", "rank", "q").join(before, ["day", "rank"], "full").join(total.select("day"), "day").groupBy("day").agg((F.sum(F.abs(F.coalesce("q", F.lit(0.0)) - F.coalesce("was", F.lit(0.0)))) / 2).alias("drift"))
    weighted = blocks.build(ss, "weighted", 1 << 20, days.where(F.col("day") == F.lit(first)).select("s", F.col("n").cast("double").alias("q")))
    plain, heavy = (blocks.crossings(x).select("rank", F.col("crossings").alias(c)) for x, c in ((index(s, d, "centroid", "c_name", 1 << 20), "a"), (weighted, "b")))
    out = q.join(plain, "rank").join(heavy, "rank").groupBy("day").agg(F.max("total").alias("n"), F.sum(-F.col("q") * F.log2("q")).alias("h"), (F.sum(F.col("n") * F.col("a")) / F.sum("n")).alias("a"), (F.sum(F.col("n") * F.col("b")) / F.sum("n")).alias("b")).join(moved, "day")
    return out.select("day", "n", *[F.round(c, 6).alias(k) for c, k in (("h", "entropy"), ("drift", "drift"), ("a", "paths"), ("b", "paths_weighted"))])


def _drift_sql() -> str:
    days = "SELECT date_trunc('day', ts) AS day, 'Customer#' || lpad(CAST(user_id AS VARCHAR), 9, '0') AS s, count(*) AS n FROM events WHERE s IN (SELECT c_name FROM customer) GROUP BY 1, 2"
    first = f"SELECT s, n FROM ({days}) WHERE day = (SELECT min(day) FROM ({days}))"
    one, two = (f"(WITH {heavy_sql('c_name', 1 << 20, w)} SELECT rank, crossings FROM f)" for w in ("", first))
    return f"""WITH {ranked("c_name")}, ds AS (SELECT day, rank, n FROM ({days}) JOIN r USING (s)), q AS (SELECT day, rank, n, sum(n) OVER (PARTITION BY day) AS total, n / sum(n) OVER (PARTITION BY day) AS q FROM ds),
was AS (SELECT day + INTERVAL 1 day AS day, rank, q AS w FROM q), mv AS (SELECT day, sum(abs(coalesce(q, 0) - coalesce(w, 0))) / 2 AS drift FROM q FULL JOIN was USING (day, rank) WHERE day IN (SELECT day FROM q) GROUP BY day),
o AS (SELECT day, CAST(max(total) AS BIGINT) AS n, sum(-q * log2(q)) AS h, sum(n * a.crossings) / sum(n) AS pa, sum(n * z.crossings) / sum(n) AS pz FROM q JOIN {one} a USING (rank) JOIN {two} z USING (rank) GROUP BY day)
SELECT day, n, round(h, 6) AS entropy, round(drift, 6) AS drift, round(pa, 6) AS paths, round(pz, 6) AS paths_weighted FROM o JOIN mv USING (day)"""


def _workloads() -> None:
    put("w_fig1", lambda s, d: coding.rear_encode(tables.literal(s, list(tables.FIG1))).join(coding.front_encode(tables.literal(s, list(tables.FIG1))).select("rank", "lcp"), "rank").select("rank", "lcp", "suffix", "drop"), "SELECT * FROM (VALUES (1, 0, 'acaat', 0), (2, 3, 'cg', 2), (3, 3, 'ta', 2), (4, 0, 'ctataata', 5), (5, 5, 'g', 3), (6, 5, 'tac', 1), (7, 4, 'gt', 4)) AS t(rank, lcp, suffix, drop)")
    SQL["w_fig1"] = "SELECT CAST(rank AS BIGINT) AS rank, CAST(lcp AS BIGINT) AS lcp, suffix, CAST(drop AS BIGINT) AS drop FROM (" + SQL["w_fig1"] + ")"
    put("w_fig1_layout", lambda s, d: _paths(tables.literal(s, list(tables.FIG1))).drop("block_id"), "SELECT CAST(a AS BIGINT) AS preorder, CAST(r AS BIGINT) AS rank, CAST(p AS BIGINT) AS parent, CAST(n AS BIGINT) AS degree, CAST(l AS BIGINT) AS lefts, CAST(c AS BIGINT) AS crossings FROM (VALUES (0, 4, -1, 4, 1, 1), (1, 1, 0, 2, 0, 2), (2, 2, 1, 0, 0, 3), (3, 3, 1, 0, 0, 3), (4, 5, 0, 0, 0, 2), (5, 6, 0, 0, 0, 2), (6, 7, 0, 0, 0, 2)) AS t(a, r, p, n, l, c)")
    put("w_hard", _hard_rows, HARD_SQL)
    every = ("url", "c_name", "s_name", "p_name", "p_brand", "p_type", "n_name", "source", "props", "event_type", "priority")
    put("w_space_all", lambda s, d: cost.space_report({n: dictionary(s, d, n) for n in every}), space_sql(every))
    put("w_space_long", lambda s, d: cost.space_report({n: dictionary(s, d, n) for n in LONG}), space_sql(LONG, counted_long))
    for name in ("c_name", "s_name", "p_brand", "n_name", "p_name", "props"):
        put(f"w_names_{name}", _answers(name, "centroid", "rank"), asked(name) + ANSWERS["rank"])
        put(f"w_prefix_{name}", _answers(name, "sampled", "prefix_count"), asked(name) + ANSWERS["prefix_count"])
    for name, own in (("w_names", ("c_name", "s_name")), ("w_small", ("n_name", "p_brand", "priority", "event_type"))):
        put(name, _ranks_of(own), " UNION ALL ".join(f"SELECT '{x}' AS dataset, qid, rank FROM ({asked(x)}{ANSWERS['rank']})" for x in own))
    put("w_url", _four_queries, asked() + "SELECT 'member' AS kind, qid AS id, CAST(EXISTS (SELECT 1 FROM r WHERE s = pattern) AS BIGINT) AS value FROM q UNION ALL SELECT 'rank', qid, count(s) FROM q LEFT JOIN r ON s <= pattern GROUP BY qid UNION ALL SELECT 'prefix', qid, count(*) FROM q JOIN r ON starts_with(s, pattern) GROUP BY qid UNION ALL SELECT 'select', rank, length(s) FROM r")
    put("w_documents", lambda s, d: _build(index(s, d, "capped", "document")), _build_sql("capped", "document"))
    put("w_documents_probe", _document_probes, _document_probes_sql())
    put("w_documents_transfers", _document_transfers)
    put("w_benchmark_probe", lambda s, d: query.prefix_count(dictionary(s, d, "document"), read(s, d, "benchmark").select(F.col("item_id").alias("qid"), F.col("text").alias("pattern"))).select(F.col("qid").alias("item_id"), "n"), "SELECT item_id, count(DISTINCT d.text) AS n FROM benchmark b JOIN documents d ON starts_with(d.text, b.text) GROUP BY item_id")
    put("w_weighted_parts", lambda s, d: _weighted_depth(s, d, "p_name"), _depth_sql("p_name"))
    put("w_weighted_urls", lambda s, d: _weighted_depth(s, d, "url"), _depth_sql("url"))
    put("w_weighted_customers", lambda s, d: _weighted_depth(s, d, "c_name"), _depth_sql("c_name"))
    put("w_eps_sweep", _eps_sweep, " UNION ALL ".join(f"SELECT * FROM ({restart_bound_sql(e)})" for e in EPSILONS))
    put("w_invalid_blocks", lambda s, d: blocks.build(tables.string_set(tables.hard_case(s, 256), "s", 1), "sampled").blocks.select("block_id", "n", "valid"), "SELECT CAST(i AS BIGINT) AS block_id, CAST(64 AS BIGINT) AS n, i = 0 AS valid FROM range(4) AS t(i)")
    put("w_block_sweep", _sweep_block)
    put("w_B_sweep", lambda s, d: cost.block_transfers(blocks.traces(index(s, d, "centroid"), patterns(dictionary(s, d, "url")), "prefix")))
    put("w_node_fanout", _fanouts)
    put("w_sigma", _sigma, _sigma_sql())
    put("w_labels", _labels, f"WITH dl AS (SELECT lang, source, quality, text FROM documents LEFT JOIN labels USING (doc_id)), {_group_sql('lang, source, quality', 'dl', 'char')}, m AS (SELECT *, (SELECT count(DISTINCT c) + 1 FROM (SELECT unnest(string_split(text, '')) AS c FROM documents) WHERE c <> '') AS sg FROM gc), z AS (SELECT lang, source, quality, k, n - k AS chars, {LT_SQL} AS bits FROM m) SELECT lang, source, quality, CAST(sum(k) AS BIGINT) AS strings, CAST(sum(chars) AS BIGINT) AS chars, round(CAST(sum(bits) AS DOUBLE), 2) AS bits FROM z GROUP BY ROLLUP (lang, source, quality)")
    put("w_stream_queries", lambda s, d: streams.stream_rank(s, d, index(s, d, "centroid", "c_name")), "WITH " + ranked("c_name") + ", e AS (SELECT event_id, 'Customer#' || lpad(CAST(user_id AS VARCHAR), 9, '0') AS pattern FROM events) SELECT event_id, pattern IN (SELECT s FROM r) AS found, (SELECT count(*) FROM r WHERE s <= pattern) AS rank FROM e")
    put("w_stream_weights", streams.stream_weights, "SELECT date_trunc('day', ts) AS day, 'Customer#' || lpad(CAST(user_id AS VARCHAR), 9, '0') AS s, count(*) AS n FROM events GROUP BY 1, 2")
    put("w_stream_drift", _drift, _drift_sql())


def _labels(s: SparkSession, d: str) -> DataFrame:
    """One dictionary of distinct texts per language, source and quality; strings, characters and least bits, rolled up."""
    labels = ("lang", "source", "quality")
    ss = _grouped(s, d, "documents", labels, "text")
    symbols = read(s, d, "documents").where("text is not null").select(F.explode(F.array_distinct(F.split("text", ""))).alias("c")).where("c <> ''").distinct().count() + 1
    own = cost.group_counts(ss, list(labels)).withColumn(S, F.lit(symbols).cast("long")).withColumn("quality", F.col("quality").cast("int")).withColumn("bits", _lt())
    return own.rollup(*labels).agg(F.sum(K).alias("strings"), F.sum(F.col(N) - F.col(K)).alias("chars"), F.round(F.sum("bits"), 2).alias("bits"))


# ---- surrounding operators -------------------------------------------------------------


def _udaf_sql() -> str:
    own = _group_sql("lang", "(SELECT DISTINCT lang, source AS text FROM documents)", "char")
    sigma = "(SELECT count(DISTINCT c) + 1 FROM (SELECT unnest(string_split(text, '')) AS c FROM tx WHERE tx.lang IS NOT DISTINCT FROM gc.lang) WHERE c <> '')"
    return f"WITH {own}, m AS (SELECT *, {sigma} AS sg FROM gc) SELECT lang, round(CAST({LT_SQL} AS DOUBLE), 3) AS bits FROM m"


def _generic() -> None:
    put("scan_project_url", lambda s, d: read(s, d, "pages").select("page_id", "url"), "SELECT page_id, url FROM pages")
    put("filter_prefix", lambda s, d: read(s, d, "pages").where(F.col("url").startswith("https://")).select("page_id", "url"), "SELECT page_id, url FROM pages WHERE starts_with(url, 'https://')")
    put("filter_like_range", lambda s, d: read(s, d, "customer").where("c_name >= 'Customer#00000001' and c_name < 'Customer#00000002' and c_name like 'Customer#%'").select("c_custkey", "c_name"), "SELECT c_custkey, c_name FROM customer WHERE c_name >= 'Customer#00000001' AND c_name < 'Customer#00000002' AND c_name LIKE 'Customer#%'")
    u = lambda s, d: dictionary(s, d, "url")
    for hint in ("broadcast", "shuffle_hash", "merge"):
        put({"broadcast": "join_broadcast_member", "shuffle_hash": "join_hash_member", "merge": "join_smj_member"}[hint], lambda s, d, h=hint: query.member(u(s, d), patterns(u(s, d)), h if h != "broadcast" or u(s, d).size <= blocks.MAX_ROUTER else "merge"), asked() + ANSWERS["member"])
    put("join_smj_rank", lambda s, d: _ranks(u(s, d)).join(u(s, d).df.select("rank", "s").hint("merge"), "rank"), f"WITH {ranked()} {ANSWERS['select']}")
    put("join_semi", lambda s, d: patterns(u(s, d)).join(u(s, d).df, F.col("pattern") == F.col("s"), "left_semi"), asked() + "SELECT qid, pattern FROM q SEMI JOIN r ON s = pattern")
    put("join_anti", lambda s, d: patterns(u(s, d)).join(u(s, d).df, F.col("pattern") == F.col("s"), "left_anti"), asked() + "SELECT qid, pattern FROM q ANTI JOIN r ON s = pattern")
    put("join_range_blocks", lambda s, d: blocks.route_by_range(index(s, d, "centroid", "url", 64), patterns(u(s, d)), "rank").groupBy("qid").agg(F.min("block_id").alias("block_id")), asked() + "SELECT qid, greatest(CAST(ceil(count(r.s) / 64) AS BIGINT) - 1, 0) AS block_id FROM q LEFT JOIN r ON s <= pattern GROUP BY qid")
    put("join_asof_predecessor", lambda s, d: query.predecessor(u(s, d), patterns(u(s, d)), strict=True), asked() + "SELECT qid, max(s) AS s FROM q JOIN r ON s < pattern GROUP BY qid")
    put("join_interval_prefix", lambda s, d: query.prefix_range(u(s, d), patterns(u(s, d))), asked() + ANSWERS["prefix_range"])
    put("join_full_outer_dicts", lambda s, d: _outer(s, d), "SELECT coalesce(a.s, b.s) AS s, a.s IS NOT NULL AS known, b.s IS NOT NULL AS asked FROM (SELECT DISTINCT c_name AS s FROM customer) a FULL JOIN (SELECT DISTINCT 'Customer#' || lpad(CAST(user_id AS VARCHAR), 9, '0') AS s FROM events) b ON a.s = b.s")
    put("join_theta_rank", lambda s, d: baselines.theta_rank(dictionary(s, d, "n_name"), patterns(dictionary(s, d, "n_name"))), asked("n_name") + ANSWERS["rank"])
    put("agg_group_lang", lambda s, d: read(s, d, "documents").groupBy("lang").agg(F.count("*").alias("n"), F.countDistinct("source").alias("sources"), F.max(F.length("text")).cast("long").alias("longest")), "SELECT lang, count(*) AS n, count(DISTINCT source) AS sources, CAST(max(length(text)) AS BIGINT) AS longest FROM documents GROUP BY lang")
    put("agg_distinct", lambda s, d: read(s, d, "pages").agg(F.countDistinct("url").alias("urls"), F.countDistinct(F.substring_index("url", "/", 3)).alias("hosts")), "SELECT count(DISTINCT url) AS urls, count(DISTINCT array_to_string(string_split(url, '/')[1:3], '/')) AS hosts FROM pages")
    put("agg_rollup_space", lambda s, d: read(s, d, "documents").rollup("lang", "source").agg(F.sum(F.octet_length("text")).cast("long").alias("chars")), "SELECT lang, source, CAST(sum(octet_length(encode(text))) AS BIGINT) AS chars FROM documents GROUP BY ROLLUP (lang, source)")
    put("agg_cube_labels", lambda s, d: read(s, d, "labels").cube("quality", "toxic").agg(F.count("*").alias("n")), "SELECT quality, toxic, count(*) AS n FROM labels GROUP BY CUBE (quality, toxic)")
    put("agg_grouping_sets", lambda s, d: _grouping(s, d), "SELECT lang, source, count(*) AS n FROM documents GROUP BY GROUPING SETS ((lang), (source), ())")
    put("win_rank_family", lambda s, d: _rank_family(s, d), "SELECT p_partkey, row_number() OVER (PARTITION BY p_brand ORDER BY p_retailprice, p_partkey) AS rn, rank() OVER (PARTITION BY p_brand ORDER BY p_retailprice) AS rk, dense_rank() OVER (PARTITION BY p_brand ORDER BY p_retailprice) AS dr FROM part")
    put("win_running_chars", lambda s, d: _running(u(s, d)), f"WITH {ranked()} SELECT rank, CAST(sum(length(s)) OVER (ORDER BY rank) AS BIGINT) AS chars FROM r")
    put("win_moving_lcp", lambda s, d: _moving(u(s, d), 3), f"WITH {lagged()} SELECT rank, max(lcp) OVER (ORDER BY rank ROWS BETWEEN 3 PRECEDING AND CURRENT ROW) AS most FROM l")
    put("topk_completions", lambda s, d: u(s, d).df.where(F.col("s").startswith("https://")).select("rank", "s").orderBy("rank").limit(10), f"WITH {ranked()} SELECT rank, s FROM r WHERE starts_with(s, 'https://') ORDER BY rank LIMIT 10")
    names = lambda s, d: read(s, d, "customer").select(F.col("c_name").alias("s"))
    asked_for = lambda s, d: read(s, d, "events").select(streams.customer().alias("s"))
    both = ("SELECT c_name AS s FROM customer", "SELECT 'Customer#' || lpad(CAST(user_id AS VARCHAR), 9, '0') AS s FROM events")
    put("set_union", lambda s, d: names(s, d).union(asked_for(s, d)).distinct(), " UNION ".join(both))
    put("set_intersect", lambda s, d: names(s, d).intersect(asked_for(s, d)), " INTERSECT ".join(both))
    put("set_except", lambda s, d: names(s, d).subtract(asked_for(s, d)), " EXCEPT ".join(both))
    put("fn_string", lambda s, d: read(s, d, "customer").select("c_custkey", F.upper("c_mktsegment").alias("u"), F.lpad(F.col("c_custkey").cast("string"), 12, "0").alias("l"), F.reverse("c_name").alias("r"), F.octet_length("c_name").cast("long").alias("n"), F.levenshtein("c_name", F.lit("Customer#000000001")).cast("long").alias("d")), "SELECT c_custkey, upper(c_mktsegment) AS u, lpad(CAST(c_custkey AS VARCHAR), 12, '0') AS l, reverse(c_name) AS r, CAST(octet_length(encode(c_name)) AS BIGINT) AS n, levenshtein(c_name, 'Customer#000000001') AS d FROM customer")
    put("fn_url_parts", lambda s, d: read(s, d, "pages").select("page_id", F.regexp_extract("url", "^(https?)://", 1).alias("scheme"), F.regexp_extract("url", "^https?://([^/]+)", 1).alias("host")), "SELECT page_id, regexp_extract(url, '^(https?)://', 1) AS scheme, regexp_extract(url, '^https?://([^/]+)', 1) AS host FROM pages")
    put("fn_array_lcp", lambda s, d: _array_lcp(s, d), f"SELECT p_partkey, {_lcp('p_name', 'p_type')} AS lcp FROM part")
    put("fn_map_alphabet", lambda s, d: trie.alphabet(u(s, d), "char").select("symbol", F.ascii("symbol").cast("long").alias("code")), f"WITH {ranked()} SELECT DISTINCT x AS symbol, CAST(ascii(x) AS BIGINT) AS code FROM (SELECT unnest(string_split(s, '')) AS x FROM r)")
    put("fn_json_props", lambda s, d: read(s, d, "events").select("event_id", F.from_json("props", "k int").getField("k").cast("long").alias("k")), "SELECT event_id, CAST(json_extract(props, '$.k') AS BIGINT) AS k FROM events")
    put("fn_date_weights", lambda s, d: read(s, d, "orders").groupBy(F.date_trunc("month", "o_orderdate").alias("month")).agg(F.count("*").alias("n")), "SELECT date_trunc('month', o_orderdate) AS month, count(*) AS n FROM orders GROUP BY 1")
    put("fn_embedding_explode", lambda s, d: read(s, d, "embeddings").select("vec_id", F.size("embedding").cast("long").alias("n"), F.round(F.aggregate("embedding", F.lit(0.0), lambda a, x: a + x.cast("double")), 3).alias("total")), "SELECT vec_id, CAST(len(embedding) AS BIGINT) AS n, round(list_sum(list_transform(embedding, lambda x: CAST(x AS DOUBLE))), 3) AS total FROM embeddings")
    put("stream_tumbling_weights", streams.tumbling, "SELECT time_bucket(INTERVAL 1 day, ts) AS start, event_type, count(*) AS n FROM events GROUP BY 1, 2")
    put("stream_sliding", streams.sliding, "SELECT s AS start, count(*) AS n FROM (SELECT unnest([time_bucket(INTERVAL 1 day, ts), time_bucket(INTERVAL 1 day, ts) - INTERVAL 1 day]) AS s FROM events) GROUP BY 1")
    put("stream_session", streams.session, "WITH g AS (SELECT user_id, ts, CASE WHEN ts - lag(ts) OVER w < INTERVAL 1 hour THEN 0 ELSE 1 END AS f FROM events WINDOW w AS (PARTITION BY user_id ORDER BY ts)), i AS (SELECT user_id, ts, sum(f) OVER (PARTITION BY user_id ORDER BY ts ROWS UNBOUNDED PRECEDING) AS k FROM g) SELECT user_id, min(ts) AS start, count(*) AS n FROM i GROUP BY user_id, k")
    put("stream_static_join", streams.static_join, "SELECT event_id, c_custkey FROM events JOIN customer ON c_name = 'Customer#' || lpad(CAST(user_id AS VARCHAR), 9, '0')")
    put("stream_stream_join", streams.stream_join, "SELECT a.event_id AS first_id, b.event_id AS next_id FROM events a JOIN events b ON a.user_id = b.user_id AND b.ts > a.ts AND b.ts <= a.ts + INTERVAL 10 minute")
    put("stream_dedup_watermark", streams.dedup_watermark)
    put("stream_decayed_weights", streams.decayed, "SELECT 'Customer#' || lpad(CAST(user_id AS VARCHAR), 9, '0') AS s, round(sum(pow(0.5, (m - epoch(ts)) / 86400.0)), 6) AS weight, count(*) AS n FROM (SELECT *, max(epoch(ts)) OVER (PARTITION BY user_id) AS m FROM events) GROUP BY user_id")
    put("stream_dedup", streams.dedup, "SELECT DISTINCT user_id, event_type FROM events")
    put("udtf_prefix_range", lambda s, d: sqlapi.prefix_by_udtf(s, index(s, d, "centroid"), "https://"), f"WITH {ranked()} SELECT rank, s FROM r WHERE starts_with(s, 'https://')")
    put("udaf_lt_bits", lambda s, d: sqlapi.lt_by_source(s, read(s, d, "documents")), _udaf_sql())
    put("datasource_prefix", lambda s, d: sqlapi.read_index(s, index(s, d, "centroid")).where(F.col("s").startswith("https://")), f"WITH {ranked()} SELECT rank, s FROM r WHERE starts_with(s, 'https://')")


def _running(ss) -> DataFrame:
    """Running characters by rank: a window inside each partition on a base of one row per partition."""
    n = F.length("s")
    base = ss.df.groupBy("pid").agg(F.sum(n).alias("own"))
    base = F.broadcast(base.select("pid", F.coalesce(F.sum("own").over(W.orderBy("pid").rowsBetween(W.unboundedPreceding, -1)), F.lit(0)).alias("base")))  # one row per partition
    run = F.sum(n).over(W.partitionBy("pid").orderBy("rank").rowsBetween(W.unboundedPreceding, 0))
    return ss.df.join(base, "pid").select("rank", (F.col("base") + run).cast("long").alias("chars"))


def _moving(ss, before: int) -> DataFrame:
    """Largest common prefix among a string and the ``before`` ones before it, across partition seams."""
    ahead = ss.df.select(F.explode(F.sequence("rank", F.col("rank") + before)).alias("rank"), "lcp")
    return ahead.where(F.col("rank") <= ss.size).groupBy("rank").agg(F.max("lcp").alias("most"))


def _outer(s: SparkSession, d: str) -> DataFrame:
    a = read(s, d, "customer").select(F.col("c_name").alias("a")).distinct()
    b = read(s, d, "events").select(streams.customer().alias("b")).distinct()
    return a.join(b, F.col("a") == F.col("b"), "full_outer").select(F.coalesce("a", "b").alias("s"), F.col("a").isNotNull().alias("known"), F.col("b").isNotNull().alias("asked"))


def _grouping(s: SparkSession, d: str) -> DataFrame:
    return s.sql("SELECT lang, source, count(*) AS n FROM {docs} GROUP BY GROUPING SETS ((lang), (source), ())", docs=read(s, d, "documents").select("lang", "source"))


def _rank_family(s: SparkSession, d: str) -> DataFrame:
    by = W.partitionBy("p_brand").orderBy("p_retailprice")
    return read(s, d, "part").select("p_partkey", F.row_number().over(W.partitionBy("p_brand").orderBy("p_retailprice", "p_partkey")).cast("long").alias("rn"), F.rank().over(by).cast("long").alias("rk"), F.dense_rank().over(by).cast("long").alias("dr"))


def _array_lcp(s: SparkSession, d: str) -> DataFrame:
    same = F.zip_with(F.split("p_name", ""), F.split("p_type", ""), lambda x, y: F.coalesce(x == y, F.lit(False)))
    lcp = F.coalesce(F.nullif(F.array_position(same, False), F.lit(0)) - 1, F.least(F.length("p_name"), F.length("p_type")))
    return read(s, d, "part").select("p_partkey", lcp.cast("long").alias("lcp"))


# ---- bit structures --------------------------------------------------------------------


def _with_bases(rows: DataFrame, totals: dict, columns: dict) -> DataFrame:
    """Rows of blocks with what the blocks before them add up to: one row per block is summed."""
    before = W.orderBy("block_id").rowsBetween(W.unboundedPreceding, -1)
    per = rows.groupBy("block_id").agg(*[c.alias(k) for k, c in totals.items()])
    base = per.select("block_id", *[F.coalesce((F.sum if how == "sum" else F.max)(k).over(before), F.lit(0)).alias(f"base_{k}") for k, how in columns.items()])
    return rows.join(base, "block_id")


def _rank_select(ss) -> DataFrame:
    rows = _by_block(ss, layouts.rank_select, "i long, bit long, ones long, place long")
    out = _with_bases(rows, {"ones": F.max("ones"), "place": F.max("place")}, {"ones": "sum", "place": "max"})
    return out.select("i", "bit", (F.col("ones") + F.col("base_ones")).alias("ones"), F.greatest("place", "base_place").alias("place"))


def _sparse(ss) -> DataFrame:
    out = _with_bases(_by_block(ss, layouts.sparse, "i long, value long"), {"value": F.max("value")}, {"value": "sum"})
    return out.select("i", (F.col("value") + F.col("base_value")).alias("value"))


#: A root path with twelve hanging subtrees: two left ones and a right one above a node that holds three and one.
FIG2 = ["a", "b", "z", "ma", "mb", "mc", "mz", "mma", "mmb", "mmc", "mmd", "mme", "mmf"]


def _bits() -> None:
    put("bits_rank_select", _url(_rank_select), f"WITH {lagged()}, x AS (SELECT rank AS i, CAST(CASE WHEN lcp > 20 THEN 1 ELSE 0 END AS BIGINT) AS bit FROM l) SELECT i, bit, CAST(sum(bit) OVER (ORDER BY i) AS BIGINT) AS ones, CAST(coalesce(max(CASE WHEN bit = 1 THEN i END) OVER (ORDER BY i), 0) AS BIGINT) AS place FROM x")
    put("bits_sparse", _url(_sparse), f"WITH {ranked()} SELECT rank AS i, CAST(sum(length(s)) OVER (ORDER BY rank) AS BIGINT) AS value FROM r")
    put("bits_symbols", _url(lambda ss: _by_block(ss, layouts.symbols, "i long, value long").select("i", "value")), f"WITH {ranked()} SELECT rank AS i, CAST(ascii(right(s, 1)) AS BIGINT) AS value FROM r")
    put("dfuds_tree", lambda s, d: _by_block(dictionary(s, d, "c_name"), lambda rows: [(layouts.degree_tree(rows).text(),)], "tree string"), f"WITH {degrees_sql('c_name')} SELECT b AS block_id, '(' || string_agg(repeat('(', degree) || ')', '' ORDER BY lo, d) AS tree FROM o GROUP BY b")
    put("dfs_vs_dfuds", lambda s, d: _by_block(dictionary(s, d, "c_name"), layouts.places, "node long, place long, back long"), _places_sql("c_name"))
    put("cardinal_tree", lambda s, d: _by_block(dictionary(s, d, "s_name"), layouts.children, "lo long, depth long, symbol long, child long"), _CHILDREN_SQL)
    put("centroid_branch", lambda s, d: _by_block(dictionary(s, d, "s_name"), layouts.branches, "level long, symbol long, ordinal long"), _branches_sql("s_name"))
    want = [(1, "a", 0), (1, "b", 1), (1, "z", 11), (2, "a", 2), (2, "b", 3), (2, "c", 4), (2, "z", 10), *((3, c, 5 + i) for i, c in enumerate("bcdef"))]
    put("w_fig2", lambda s, d: _by_block(tables.literal(s, FIG2), layouts.branches, "level long, symbol long, ordinal long").drop("block_id"), "SELECT CAST(l AS BIGINT) AS level, CAST(ascii(c) AS BIGINT) AS symbol, CAST(o AS BIGINT) AS ordinal FROM (VALUES " + ", ".join(f"({a}, '{c}', {o})" for a, c, o in want) + ") AS t(l, c, o)")
    put("symbol_group", lambda s, d: _by_block(dictionary(s, d, "s_name"), layouts.groups, "grp long, symbol long, ordinal long"), _groups_sql("s_name"))


_CHILDREN_SQL = f"WITH {heavy_sql('s_name')} SELECT b AS block_id, min(lo) OVER (PARTITION BY b, v) AS lo, length(v) AS depth, CAST(c AS BIGINT) AS symbol, lo AS child FROM ch"


for _fill in (_bits, _measures, _encodings, _dictionaries, _queries, _baselines, _costs, _workloads, _generic):
    _fill()


def forget() -> None:
    """Drop what the session keeps: sets, indexes, groups and stream folders are made anew by the next query."""
    for held in (tables._SETS, _BUILT, _GROUPED, streams._COPIES):
        held.clear()


def queries() -> dict[str, Query]:
    return dict(Q)


def oracle_sql() -> dict[str, str]:
    return dict(SQL)
