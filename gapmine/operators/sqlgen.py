"""The miner as one SQL text, for Spark or DuckDB: levels unrolled into common table expressions.

In DuckDB's text a window of a pattern is a row. In Spark's, a block of neighbouring windows is: the row has words with a bit for each window, a pattern's
words are and-ed with an event's, and a support is a sum of bits."""

from __future__ import annotations

DIALECTS = {"spark": "DIV", "duckdb": "//"}
#: Words of a row in Spark's text, and partitions that blocks are dealt to: a given number, since adaptive execution would put these small inputs of long tasks into a few.
WORDS, PARTS = 8, 48


def windows_sql(L: int, dialect: str) -> str:
    """CTE w (wid, sym, off) over a CTE seq (sym, t)."""
    if dialect == "spark":
        return (
            f"w AS (SELECT a.wid, b.sym, b.t - a.wid AS off FROM (SELECT DISTINCT t AS wid, t DIV {L} AS seg FROM seq) a "
            f"JOIN (SELECT sym, t, seg FROM seq LATERAL VIEW explode(array(t DIV {L}, t DIV {L} - 1)) x AS seg) b ON a.seg = b.seg AND b.t >= a.wid AND b.t < a.wid + {L})"
        )
    return f"w AS (SELECT a.wid, b.sym, b.t - a.wid AS off FROM (SELECT DISTINCT t AS wid FROM seq) a JOIN seq b ON b.t >= a.wid AND b.t < a.wid + {L})"


def grid_sql(name: str, I: int, match: str, dialect: str, where: str = "") -> str:
    div = DIALECTS[dialect]
    if match == "exact":
        return f"{name} AS (SELECT wid, sym, off AS g FROM w {where})"
    low = f"SELECT wid, sym, off {div} {I} AS g FROM w {where}"
    if match == "disjoint":
        return f"{name} AS (SELECT DISTINCT wid, sym, g FROM ({low}) x)"
    return f"{name} AS (SELECT DISTINCT wid, sym, g FROM ({low} UNION ALL SELECT wid, sym, off {div} {I} + 1 AS g FROM w {where}) x)"


def words_sql(L: int, I: int, match: str, delta: int) -> list[str]:
    """CTEs st (blk, sym, words), the windows that a symbol starts, and gr and near (blk, sym, g, words), those that have it on the grid."""
    bit = "shiftleft(1L, CAST(pmod(x.wid, 64) AS INT))"
    size = 64 * WORDS
    words = ", ".join(f"bit_or(CASE WHEN pmod(x.wid, {size}) DIV 64 = {j} THEN {bit} ELSE 0L END) AS b{j}" for j in range(WORDS))
    held = f"(x.wid - pmod(x.wid, {size})) DIV {size} AS blk, x.sym"
    values = {"exact": "array(off)", "disjoint": f"array(off DIV {I})", "cumulative": f"array(off DIV {I}, off DIV {I} + 1)"}[match]
    dealt = lambda rows: f"SELECT /*+ REPARTITION({PARTS}, blk) */ * FROM ({rows}) y"
    on_grid = lambda where: dealt(f"SELECT {held}, x.g, {words} FROM (SELECT wid, sym, explode({values}) AS g FROM w{where}) x GROUP BY 1, 2, 3")
    starts = dealt(f"SELECT {held}, {words} FROM (SELECT t AS wid, sym FROM seq) x GROUP BY 1, 2")
    return [f"st AS ({starts})", f"gr AS ({on_grid('')})", f"near AS ({on_grid(f' WHERE off <= {delta}')})"]


def both_sql(a: str) -> tuple[str, str]:
    """The words that a row a has in common with a row b, as columns, and whether there are any."""
    each = [f"{a}.b{j} & b.b{j}" for j in range(WORDS)]
    return ", ".join(f"{x} AS b{j}" for j, x in enumerate(each)), "(" + " | ".join(f"({x})" for x in each) + ") <> 0"


def mining_ctes(l: int, L: int, delta: int, I: int, *, dialect: str, match: str = "cumulative", theta0: int = 2, budgets: dict[int, str] | None = None, theta_fixed: int | None = None, suffix_check: bool = True) -> list[str]:
    """CTEs w, gr, near, then p2..pl (windows), c2..cl (counts), t2.. (thresholds), k2.. (kept). budgets: an SQL scalar for each size; absent: no bound."""
    I = 1 if match == "exact" else I
    budgets = budgets or {}
    words = dialect == "spark"
    parts = [windows_sql(L, dialect), *(words_sql(L, I, match, delta) if words else [grid_sql("gr", I, match, dialect), grid_sql("near", I, match, dialect, f"WHERE off <= {delta}")])]
    at, support = ("blk", "sum(" + " + ".join(f"bit_count(b{j})" for j in range(WORDS)) + ")") if words else ("wid", "count(*)")
    for i in range(2, l + 1):
        names = [*(f"s{j}" for j in range(1, i + 1)), *(f"g{j}" for j in range(1, i))]
        if i == 2:
            body = f"SELECT a.sym AS s1, b.sym AS s2, b.g AS g1, a.wid FROM (SELECT DISTINCT t AS wid, sym FROM seq) a JOIN near b ON a.wid = b.wid AND a.sym <> b.sym WHERE b.g * {I} <= {delta}"
            if words:
                both, some = both_sql("a")
                body = f"SELECT a.sym AS s1, b.sym AS s2, b.g AS g1, a.blk, {both} FROM st a JOIN near b ON a.blk = b.blk AND a.sym <> b.sym AND {some} WHERE b.g * {I} <= {delta}"
        else:
            old = [*(f"s{j}" for j in range(1, i)), *(f"g{j}" for j in range(1, i - 1))]
            so_far = " + ".join(f"p.g{j}" for j in range(1, i - 1))
            same = " AND ".join(f"p.{c} = k.{c}" for c in old)
            fresh = " AND ".join(f"b.sym <> p.s{j}" for j in range(1, i))
            suffix = ""
            if suffix_check:
                tail = [f"q.s{j} = p.s{j + 1}" for j in range(1, i - 1)] + [f"q.s{i - 1} = b.sym"] + [f"q.g{j} = p.g{j + 1}" for j in range(1, i - 2)] + [f"q.g{i - 2} = b.g - ({so_far})"]
                suffix = f" JOIN k{i - 1} q ON " + " AND ".join(tail)
            # what a budget keeps is small enough to go to each task; Spark can't know and would sort and shuffle all windows of the size before
            hint = "/*+ BROADCAST(k" + (", q" if suffix else "") + ") */ " if words and i - 1 in budgets else ""
            picked = hint + ", ".join([*(f"p.s{j}" for j in range(1, i)), f"b.sym AS s{i}", *(f"p.g{j}" for j in range(1, i - 1)), f"b.g - ({so_far}) AS g{i - 1}", *(("p.blk", both_sql("p")[0]) if words else ("p.wid",))])
            shared = " AND " + both_sql("p")[1] if words else ""
            body = f"SELECT {picked} FROM p{i - 1} p JOIN k{i - 1} k ON {same} JOIN gr b ON p.{at} = b.{at} AND {fresh}{shared}{suffix} WHERE b.g - ({so_far}) >= 0 AND (b.g - ({so_far})) * {I} <= {delta} AND b.g * {I} <= {L}"
        parts.append(f"p{i} AS ({body})")
        listed = ", ".join(names)
        parts.append(f"c{i} AS (SELECT {listed}, {support} AS sup FROM p{i} GROUP BY {listed} HAVING {support} >= {theta0 if theta_fixed is None or i < l else theta_fixed})")
        if i < l:
            if theta_fixed is not None:
                theta = f"SELECT {theta_fixed} AS theta"
            elif i in budgets:
                theta = f"SELECT coalesce(max(CASE WHEN above > ({budgets[i]}) THEN sup END) + 1, {theta0}) AS theta FROM (SELECT sup, sum(count(*)) OVER (ORDER BY sup DESC) AS above FROM c{i} GROUP BY sup) h"
            else:
                theta = f"SELECT {theta0} AS theta"
            parts.append(f"t{i} AS ({theta})")
            parts.append(f"k{i} AS (SELECT c.* FROM c{i} c CROSS JOIN t{i} WHERE c.sup >= t{i}.theta)")
    return parts


def result_sql(l: int, I: int, k: int, rank: str = "leverage") -> str:
    """The last SELECT: text, sup, exp, leverage of the k first."""
    events = " || ',' || ".join(f"CAST(s{j} AS VARCHAR(20))" for j in range(1, l + 1))
    gaps = " || ',' || ".join(f"CAST(g{j} * {I} AS VARCHAR(20))" for j in range(1, l))
    joins = ""
    share = "(e1.sup * 1.0E0 / n.t)"
    for j in range(2, l + 1):
        share = f"({share} * (e{j}.sup * 1.0E0 / n.t))"
    for j in range(1, l + 1):
        joins += f" JOIN es e{j} ON e{j}.sym = c.s{j}"
    exp = f"({share} * n.t)"
    value = {"leverage": f"c.sup - {exp}", "support": "c.sup * 1.0E0", "lift": f"c.sup / {exp}"}[rank]
    return f"SELECT {events} || '|' || {gaps} AS text, c.sup AS sup, {exp} AS exp, c.sup - {exp} AS leverage, {value} AS freq FROM c{l} c{joins} CROSS JOIN n ORDER BY freq DESC, sup DESC, text LIMIT {k}"


def mining_sql(seq_sql: str, l: int, k: int, L: int, delta: int, I: int, *, dialect: str = "spark", rank: str = "leverage", M: int | None = None, **options) -> str:
    """A whole query over a query seq_sql that gives (sym, t)."""
    budgets: dict[int, str] = {}
    if M is not None:
        w = "(SELECT count(*) FROM (SELECT DISTINCT sym, off FROM w) z)"
        for i in range(2, l):
            if i < l - 1:
                budgets[i] = f"(({M} - {w}) {DIALECTS[dialect]} 2)"
            else:
                before = "(SELECT count(*) FROM es)" if l - 2 == 1 else f"(SELECT count(*) FROM k{l - 2})"
                budgets[i] = f"({M} - {w} - greatest({before}, {k}))"
    match = options.get("match", "cumulative")
    unit = 1 if match == "exact" else I
    head = [f"seq AS (SELECT DISTINCT sym, t FROM ({seq_sql}) s0 WHERE sym IS NOT NULL AND t IS NOT NULL)", "es AS (SELECT sym, count(*) AS sup FROM seq GROUP BY sym)", "n AS (SELECT max(t) - min(t) + 1 AS t FROM seq)"]
    return "WITH " + ",\n".join([*head, *mining_ctes(l, L, delta, I, dialect=dialect, budgets=budgets, **options)]) + "\n" + result_sql(l, unit, k, rank)
