"""Building blocks of the DuckDB statements: vectors, samples, sums."""

from __future__ import annotations


def u(*parts: object, seed: int = 7) -> str:
    """Uniform of the parts; strings are SQL expressions, salts come quoted."""
    inner = ", ".join(map(str, (seed, *parts)))
    return f"((CAST('0x' || substr(md5(concat_ws('|', {inner})), 1, 13) AS BIGINT) + 0.5) / 4503599627370496.0)"


def h(*parts: object, seed: int = 7) -> str:
    inner = ", ".join(map(str, (seed, *parts)))
    return f"CAST('0x' || substr(md5(concat_ws('|', {inner})), 1, 13) AS BIGINT)"


TOKENS = """tw AS (SELECT doc_id, unnest(range(len(w))) AS pos, lower(unnest(w)) AS word
  FROM (SELECT doc_id, regexp_extract_all(text, '[A-Za-z]+') AS w FROM documents))"""


def tokens(n: int, flow: bool = False, name: str = "v") -> str:
    where = u("'place'", "doc_id") if flow else u("'place'", "doc_id", "pos")
    return f"{TOKENS}, {name} AS (SELECT CAST(floor({where} * {n}) AS BIGINT) AS device, word AS key, CAST(count(*) AS DOUBLE) AS v FROM tw GROUP BY 1, 2)"


def parts(n: int, flow: bool = False, measure: str = "1.0", name: str = "v") -> str:
    where = u("'place'", "l_orderkey") if flow else u("'place'", "l_orderkey", "l_partkey", "l_suppkey", "l_linenumber")
    return f"{name} AS (SELECT CAST(floor({where} * {n}) AS BIGINT) AS device, l_partkey AS key, CAST(sum({measure}) AS DOUBLE) AS v FROM lineitem GROUP BY 1, 2)"


def events(measure: str = "1.0", name: str = "v") -> str:
    return f"{name} AS (SELECT event_type AS device, user_id AS key, CAST(sum({measure}) AS DOUBLE) AS v FROM events GROUP BY 1, 2 HAVING sum({measure}) <> 0)"


ACCOUNTS = "v AS (SELECT CAST(c_nationkey AS BIGINT) AS device, c_custkey AS key, sum(c_acctbal) AS v FROM customer GROUP BY 1, 2 HAVING sum(c_acctbal) <> 0)"


def nations(measure: str = "l_quantity", name: str = "v", device: str = "CAST(s_nationkey AS BIGINT)") -> str:
    return f"{name} AS (SELECT {device} AS device, l_partkey AS key, sum({measure}) AS v FROM lineitem JOIN supplier ON l_suppkey = s_suppkey GROUP BY 1, 2 HAVING sum({measure}) <> 0)"


REVENUE = "l_extendedprice * (1 - l_discount)"


def rank(v: str = "v", salt: str = "'score'", out: str = "r") -> str:
    """All values by priority."""
    s = f"(1 / {u(salt, 'device', 'key')} - 1) * v * v"
    return f"{out}_s AS (SELECT *, {s} AS score FROM {v}), {out} AS (SELECT *, row_number() OVER (PARTITION BY device ORDER BY score DESC, key) AS rn FROM {out}_s)"


def rfs(k: object, v: str = "v", salt: str = "'score'", x: str = "") -> str:
    """Entries e{x} and headers h{x}; k is a number or a column of a table b(device, k)."""
    if isinstance(k, str):
        ranked = rank(v, salt, f"q{x}") + f", r{x} AS (SELECT q{x}.*, b.k FROM q{x} JOIN {k} b USING (device))"
        k = "k"
    else:
        ranked = rank(v, salt, f"r{x}")
    return f"""{ranked},
c{x} AS (SELECT device, coalesce(max(CASE WHEN rn = {k} + 1 THEN score END), 0) AS c,
  CASE WHEN count(*) > max({k}) THEN max(CASE WHEN rn = {k} THEN score END) ELSE 0 END AS c_bar, CAST(max({k}) AS BIGINT) AS kk FROM r{x} GROUP BY device),
e{x} AS (SELECT r{x}.device, key, v, score, rn, kk AS k, c, c_bar, v + c / v AS est FROM r{x} JOIN c{x} ON r{x}.device = c{x}.device WHERE rn <= kk),
h{x} AS (SELECT device, any_value(k) AS k, count(*) AS k_sent, any_value(c) AS c, any_value(c_bar) AS c_bar FROM e{x} GROUP BY device)"""


def comb(x: str = "") -> str:
    """Sums g{x} with their bound, and o{x} with outliers marked at 100."""
    return f"""g{x} AS (SELECT key, sum(est) AS est, sum(v) AS raw_sum, count(*) AS n_contrib, (SELECT sum(c_bar) FROM h{x}) AS var_bound FROM e{x} GROUP BY key),
d{x} AS (SELECT *, CASE WHEN raw_sum = 0 OR est * est + var_bound = 0 THEN 0 ELSE est * est * est / (est * est + var_bound) / raw_sum END AS degree FROM g{x}),
o{x} AS (SELECT *, degree > 100 AS is_outlier, CASE WHEN degree > 100 THEN 0 ELSE est END AS est_clean FROM d{x})"""


def bisect(k: int, v: str = "v", halvings: int = 60) -> str:
    """Constants cc(device, k, c) of the equal-variance sampler."""
    return f"""lw AS (SELECT device, list(v * v ORDER BY v * v) AS ws, count(*) AS n, greatest(0, sum(v * v) / {k} - max(v * v)) AS lo, greatest(0, sum(v * v) / {k} - min(v * v)) AS hi FROM {v} GROUP BY device),
bi AS (SELECT 0 AS i, device, lo, hi FROM lw
  UNION ALL
  SELECT i + 1, device, CASE WHEN sp > {k} THEN (lo + hi) / 2 ELSE lo END, CASE WHEN sp > {k} THEN hi ELSE (lo + hi) / 2 END
  FROM (SELECT bi.i, bi.device, bi.lo, bi.hi, list_sum(list_transform(lw.ws, lambda w: w / (w + (bi.lo + bi.hi) / 2))) AS sp FROM bi JOIN lw ON bi.device = lw.device WHERE bi.i < {halvings})),
cc AS (SELECT bi.device, CAST({k} AS BIGINT) AS k, CASE WHEN lw.n <= {k} THEN 0 ELSE (bi.lo + bi.hi) / 2 END AS c FROM bi JOIN lw ON bi.device = lw.device WHERE bi.i = {halvings})"""


def with_(*blocks: str) -> str:
    return "WITH RECURSIVE " + ",\n".join(blocks) + "\n"
