"""SQL for DuckDB that computes the methods from the tables, by joins and common tables rather than as the operators do."""

from __future__ import annotations

from collections.abc import Sequence

from ..functions.kernel import ln_gamma


def table_of(source: str, by: Sequence[str] = (), where: str = "true", v: str = "v") -> str:
    """(k0.., v) of a FROM clause, values null left out."""
    ks = ", ".join([f"{k} AS k{i}" for i, k in enumerate(by)] or ["1 AS k0"])
    return f"SELECT {ks}, CAST({v} AS DOUBLE) AS v FROM {source} WHERE ({where}) AND ({v}) IS NOT NULL"


def n_keys(by: Sequence[str]) -> int:
    return max(1, len(by))


def ks(by: Sequence[str], of: str = "") -> str:
    return ", ".join(f"{of}k{i}" for i in range(n_keys(by)))


def same(by: Sequence[str], a: str, b: str) -> str:
    return " AND ".join(f"{a}.k{i} IS NOT DISTINCT FROM {b}.k{i}" for i in range(n_keys(by)))


def sketch_sql(rows: str, by: Sequence[str], g: str) -> str:
    """(k0.., g, sgn, idx, cnt) of a relation with k0.., v; g is a number or a column of it."""
    return f"SELECT {ks(by)}, {g} AS g, CAST(sign(v) AS INT) AS sgn, CASE WHEN v <> 0 THEN CAST(ceil(ln(abs(v)) / {g}) AS BIGINT) ELSE 0 END AS idx, count(*) AS cnt FROM {rows} GROUP BY ALL"


def finish_ctes(sk: str, by: Sequence[str], t: str) -> str:
    """Common tables that end in {t}: k0.., g, n, buckets, p and q, mad_lo, mad_hi, mad, bound of sketch relation sk."""
    return f"""{t}_b AS (
  SELECT *, CASE WHEN sgn > 0 THEN exp((idx - 1) * g) WHEN sgn < 0 THEN -exp(idx * g) ELSE 0.0 END AS lo,
    CASE WHEN sgn > 0 THEN exp(idx * g) WHEN sgn < 0 THEN -exp((idx - 1) * g) ELSE 0.0 END AS hi,
    sum(cnt) OVER (PARTITION BY {ks(by)} ORDER BY sgn, sgn * idx) AS upto, sum(cnt) OVER (PARTITION BY {ks(by)}) AS n, count(*) OVER (PARTITION BY {ks(by)}) AS buckets FROM {sk}
), {t}_p AS (
  SELECT {ks(by)}, sgn AS p_sgn, idx AS p_idx, lo AS plo, hi AS phi FROM {t}_b WHERE upto >= (n + 1) // 2 AND upto - cnt < (n + 1) // 2
), {t}_s AS (
  SELECT b.*, p.p_sgn, p.p_idx, p.plo, p.phi, CASE WHEN (sgn, sgn * idx) = (p_sgn, p_sgn * p_idx) THEN 0 WHEN (sgn, sgn * idx) > (p_sgn, p_sgn * p_idx) THEN 1 ELSE 2 END AS side
  FROM {t}_b b JOIN {t}_p p ON {same(by, 'b', 'p')}
), {t}_d AS (
  SELECT *, sum(cnt) OVER (PARTITION BY {ks(by)} ORDER BY CASE side WHEN 0 THEN -1.0 WHEN 1 THEN lo - phi ELSE plo - hi END, side) AS near FROM {t}_s
), {t}_q AS (
  SELECT {ks(by)}, sgn AS q_sgn, idx AS q_idx, lo AS qlo, hi AS qhi, side AS qside FROM {t}_d WHERE near >= (n + 1) // 2 AND near - cnt < (n + 1) // 2
), {t}_m AS (
  SELECT {ks(by, 'd.')}, sgn, idx, lo, hi FROM {t}_d d JOIN {t}_q q ON {same(by, 'd', 'q')}
  WHERE near - cnt < (n + 1) // 2 AND side <> 0 AND qside <> 0 AND side <> qside AND lo <= plo + phi - qhi AND hi >= plo + phi - qlo
), {t}_r AS (
  SELECT {ks(by, 'd.')}, d.g, d.n, d.buckets, d.p_sgn, d.p_idx, d.plo, d.phi, coalesce(m.sgn, q_sgn) AS q_sgn, coalesce(m.idx, q_idx) AS q_idx, coalesce(m.lo, qlo) AS qlo, coalesce(m.hi, qhi) AS qhi
  FROM (SELECT DISTINCT {ks(by)}, g, n, buckets, p_sgn, p_idx, plo, phi FROM {t}_d) d JOIN {t}_q q ON {same(by, 'd', 'q')} LEFT JOIN {t}_m m ON {same(by, 'd', 'm')}
), {t}_e AS (
  SELECT *, greatest(plo - qhi, qlo - phi, 0.0) AS mad_lo, greatest(phi - qlo, qhi - plo) AS mad_hi FROM {t}_r
), {t} AS (
  SELECT *, CASE WHEN mad_lo > 0 THEN 2 * mad_lo * mad_hi / (mad_lo + mad_hi) ELSE 0.0 END AS mad,
    CASE WHEN mad_hi = 0 THEN (exp(g) - 1) / (exp(g) + 1) WHEN mad_lo > 0 THEN (mad_hi - mad_lo) / (mad_hi + mad_lo) ELSE 1.0 END AS bound FROM {t}_e
)"""


def one_scan_ctes(rows: str, by: Sequence[str], alpha: float, t: str) -> str:
    return f"{t}_v AS ({rows}), {t}_k AS ({sketch_sql(f'{t}_v', by, repr(ln_gamma(alpha)))}), " + finish_ctes(f"{t}_k", by, t)


def plan_ctes(scan: str, by: Sequence[str], eps: float, t: str) -> str:
    """Common tables that end in {t}: the rows of scan with branch, beta, alpha2 and zone edges."""
    return f"""{t}_d AS (
  SELECT *, abs(p_idx - q_idx) AS kk, (p_sgn * q_sgn > 0 AND p_idx <> q_idx) AS apart, exp(3 * g) + exp(2 * g) - exp((abs(p_idx - q_idx) + 1) * g) AS under FROM {scan}
), {t}_f AS (
  SELECT *, CASE WHEN NOT apart THEN NULL WHEN p_idx < q_idx THEN least(exp((kk - 2) * g) - exp(-g) + exp(-3 * g), CASE WHEN under > 0 THEN 1 / under ELSE 'infinity'::DOUBLE END)
    ELSE least(exp(-2 * g) + exp(-3 * g) - exp(-(kk + 1) * g), 1 / (exp(3 * g) - exp(g) + exp((2 - kk) * g))) END AS floor_ FROM {t}_d
), {t}_g AS (
  SELECT *, (floor_ - 1) / (floor_ + 1) AS beta, 2 * plo - qhi AS x0, 2 * phi - qlo AS x1, plo + qlo - phi AS y0, phi + qhi - plo AS y1 FROM {t}_f
), {t} AS (
  SELECT *, CASE WHEN bound <= {eps!r} * (1 + 1e-12) THEN 'a' WHEN beta > 0 AND beta < 1 AND beta * {eps!r} > 1e-10 THEN 'b' ELSE 'c' END AS branch,
    CASE WHEN x0 + x1 <= y0 + y1 THEN x0 ELSE y0 END AS a0, CASE WHEN x0 + x1 <= y0 + y1 THEN x1 ELSE y1 END AS a1, plo AS m0, phi AS m1,
    CASE WHEN x0 + x1 <= y0 + y1 THEN y0 ELSE x0 END AS b0, CASE WHEN x0 + x1 <= y0 + y1 THEN y1 ELSE x1 END AS b1 FROM {t}_g
)"""


CLAMP = """CASE WHEN v < a0 THEN a0 WHEN v > b1 THEN b1 WHEN v > a1 AND v < m0 THEN CASE WHEN v - a1 <= m0 - v THEN a1 ELSE m0 END
    WHEN v > m1 AND v < b0 THEN CASE WHEN v - m1 <= b0 - v THEN m1 ELSE b0 END ELSE v END"""


def two_scan_ctes(rows: str, by: Sequence[str], eps: float, t: str, prune: bool = True) -> str:
    """Common tables that end in {t}: k0.., n, mad, bound, branch, buckets, scan1_mad, scan1_bound, beta."""
    own = f"(SELECT {ks(by, 'v.')}, {CLAMP if prune else 'v'} AS v, ln((1 + beta * {eps!r}) / (1 - beta * {eps!r})) AS g FROM {t}1_v v JOIN (SELECT {ks(by)}, beta, a0, a1, m0, m1, b0, b1 FROM {t}_plan WHERE branch = 'b') p ON {same(by, 'v', 'p')})"
    return f"""{one_scan_ctes(rows, by, eps, f'{t}1')}, {plan_ctes(f'{t}1', by, eps, f'{t}_plan')}, {t}2_k AS ({sketch_sql(own, by, 'g')}), {finish_ctes(f'{t}2_k', by, f'{t}2')},
{t} AS (
  SELECT {ks(by, 'p.')}, p.n, CASE p.branch WHEN 'b' THEN s.mad WHEN 'c' THEN 0.0 ELSE p.mad END AS mad, CASE p.branch WHEN 'b' THEN s.bound WHEN 'c' THEN 1.0 ELSE p.bound END AS bound, p.branch,
    CASE p.branch WHEN 'b' THEN s.buckets ELSE p.buckets END AS buckets, p.mad AS scan1_mad, p.bound AS scan1_bound, p.beta FROM {t}_plan p LEFT JOIN {t}2 s ON {same(by, 'p', 's')}
)"""


def exact_ctes(rows: str, by: Sequence[str], t: str, quantile: str = "quantile_disc(v, 0.5)") -> str:
    """Common tables that end in {t}: k0.., n, median, mad."""
    return f"""{t}_v AS ({rows}), {t}_m AS (SELECT {ks(by)}, count(*) AS n, {quantile} AS median FROM {t}_v GROUP BY ALL),
{t}_a AS (SELECT {ks(by, 'v.')}, abs(v.v - m.median) AS v FROM {t}_v v JOIN {t}_m m ON {same(by, 'v', 'm')}),
{t}_x AS (SELECT {ks(by)}, {quantile} AS mad FROM {t}_a GROUP BY ALL), {t} AS (SELECT m.*, x.mad FROM {t}_m m JOIN {t}_x x ON {same(by, 'm', 'x')})"""


def dd_ctes(rows: str, by: Sequence[str], alpha: float, t: str) -> str:
    """Common tables that end in {t}: k0.., n, median, mad by a quantile sketch applied twice."""
    g = repr(ln_gamma(alpha))

    def median(source: str, name: str) -> str:
        return f"""{name}_k AS ({sketch_sql(source, by, g)}), {name}_u AS (SELECT *, sum(cnt) OVER (PARTITION BY {ks(by)} ORDER BY sgn, sgn * idx) AS upto, sum(cnt) OVER (PARTITION BY {ks(by)}) AS n FROM {name}_k),
{name} AS (SELECT {ks(by)}, n, CASE WHEN sgn = 0 THEN 0.0 ELSE sgn * 2 * exp(idx * g) / (exp(g) + 1) END AS value FROM {name}_u WHERE upto >= ceil(0.5 * n) AND upto - cnt < ceil(0.5 * n))"""

    return f"""{t}_v AS ({rows}), {median(f'{t}_v', f'{t}_m')}, {t}_a AS (SELECT {ks(by, 'v.')}, abs(v.v - m.value) AS v FROM {t}_v v JOIN {t}_m m ON {same(by, 'v', 'm')}),
{median(f'{t}_a', f'{t}_d')}, {t} AS (SELECT {ks(by, 'm.')}, m.n, m.value AS median, d.value AS mad FROM {t}_m m JOIN {t}_d d ON {same(by, 'm', 'd')})"""


def named_keys(by: Sequence[str]) -> str:
    return "".join(f"k{i} AS {k}, " for i, k in enumerate(by))
