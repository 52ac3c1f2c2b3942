"""Registration of queries and of the SQL that DuckDB runs beside them."""

from __future__ import annotations

QUERIES: dict = {}
ORACLES: dict[str, str] = {}


def query(name: str, sql: str | None = None):
    def register(function):
        QUERIES[name] = function
        if sql is not None:
            ORACLES[name] = sql
        return function

    return register


def u32(text: str) -> str:
    return f"('0x' || substr(md5({text}), 1, 8))::BIGINT"


def orders_sql(k: int = 64) -> str:
    return f"SELECT 'all' AS grp, {u32(chr(39) + '7:' + chr(39) + ' || o_orderkey')} % {k} AS node, o_totalprice AS value, o_orderkey AS tie FROM orders"


LINEITEM_TIE = (
    "('0x' || substr(md5(concat_ws('|', l_orderkey, l_partkey, l_suppkey, l_linenumber, round(l_extendedprice * 100)::BIGINT, l_quantity::BIGINT, l_returnflag, l_linestatus)), 1, 15))::BIGINT"
)


def lineitem_sql(node: str = "l_suppkey", grp: str = "'all'") -> str:
    return f"SELECT {grp} AS grp, {node} AS node, round(l_extendedprice * 100) AS value, {LINEITEM_TIE} AS tie FROM lineitem"


def rates_sql(readings: str, eps: float, boost: float = 1.0, mode: str = "auto", cap: bool = True, k: str | None = None) -> str:
    """CTEs readings, sizes, totals, rates."""
    balanced, simple = f"{boost}::DOUBLE * sqrt(k::DOUBLE) / ({eps}::DOUBLE * n)", f"{boost}::DOUBLE / ({eps * eps!r}::DOUBLE * n)"
    base = {"balanced": balanced, "simple": simple, "auto": f"least({balanced}, {simple})"}[mode]
    p = f"CASE WHEN n_node >= n / sqrt(k::DOUBLE) THEN least({base}, {boost}::DOUBLE / ({eps}::DOUBLE * n_node)) ELSE {base} END" if cap else base
    return f"""readings AS ({readings}),
sizes AS (SELECT grp, node, count(*) AS n_node FROM readings GROUP BY grp, node),
totals AS (SELECT grp, sum(n_node)::BIGINT AS n, {k or 'count(*)'} AS k FROM sizes GROUP BY grp),
rates AS (SELECT s.grp, node, n_node, n, k, n_node >= n / sqrt(k::DOUBLE) AS large, least(1.0::DOUBLE, {p}) AS p FROM sizes s JOIN totals USING (grp))"""


def entries_sql(readings: str, eps: float, seed: int = 42, **options) -> str:
    """CTEs up to entries: drawn values with exact local ranks."""
    return f"""{rates_sql(readings, eps, **options)},
numbered AS (SELECT *, row_number() OVER (PARTITION BY grp, node ORDER BY value, tie) - 1 AS rank FROM readings),
entries AS (
  SELECT grp, node AS sample_id, n_node AS n_ground, p, value, tie, rank::DOUBLE AS rhat, {u32(f"'{seed}:' || tie")} AS u
  FROM numbered JOIN rates USING (grp, node) WHERE {u32(f"'{seed}:' || tie")} < floor(p * 4294967296.0::DOUBLE)::BIGINT)"""


#: Estimated ranks by the definition: for each entry its own rank, and the strict predecessor in every other sample.
RANKED_SQL = """others AS (
  SELECT a.grp, a.sample_id, a.tie, b.sample_id AS other, max(b.rhat) + 1 / any_value(b.p) AS est
  FROM entries a JOIN entries b ON a.grp = b.grp AND a.sample_id <> b.sample_id AND (b.value < a.value OR b.value = a.value AND b.tie < a.tie)
  GROUP BY a.grp, a.sample_id, a.tie, b.sample_id),
ranked AS (
  SELECT e.*, round(e.rhat + coalesce(o.est, 0), 6) AS rank_est
  FROM entries e LEFT JOIN (SELECT grp, sample_id, tie, sum(est) AS est FROM others GROUP BY ALL) o USING (grp, sample_id, tie))"""


def answers_sql(percents: str = "range(1, 100)", target: str = "(phi * n) // 100") -> str:
    """CTEs targets and answers, from ranked and totals."""
    return f"""targets AS (SELECT grp, n, phi::INT AS phi, ({target})::BIGINT AS target_rank FROM (SELECT grp, n, unnest({percents}) AS phi FROM totals)),
answers AS (
  SELECT grp, phi, target_rank, arg_min(value, (abs(rank_est - target_rank), value, tie)) AS value,
         arg_min(rank_est, (abs(rank_est - target_rank), value, tie)) AS rank_est
  FROM targets JOIN ranked USING (grp) GROUP BY grp, phi, target_rank)"""


#: Errors of answers, from answers and readings.
ERRORS_SQL = """counted AS (
  SELECT a.grp, a.phi, a.value, count(*) FILTER (WHERE r.value < a.value) AS below, count(*) FILTER (WHERE r.value <= a.value) AS upto, count(*) AS n
  FROM answers a JOIN readings r USING (grp) GROUP BY a.grp, a.phi, a.value),
errors AS (SELECT *, round(greatest(0, below - phi * n / 100.0::DOUBLE, phi * n / 100.0::DOUBLE - upto) / n, 9) AS error FROM counted)"""


def exact_sql(readings: str, percents: str = "range(1, 100)") -> str:
    return f"""WITH readings AS ({readings}),
numbered AS (SELECT grp, value, row_number() OVER (PARTITION BY grp ORDER BY value, tie) - 1 AS target_rank FROM readings),
targets AS (SELECT grp, phi::INT AS phi, (phi * n) // 100 AS target_rank FROM (SELECT grp, count(*) AS n, unnest({percents}) AS phi FROM readings GROUP BY grp))
SELECT grp, phi, target_rank, value FROM numbered JOIN targets USING (grp, target_rank)"""
