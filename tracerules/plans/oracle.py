"""SQL of the whole workflow for a trace, as common table expressions in the order of its steps.

Written on its own terms (unions, self-joins, windows over all values), so that it
can tell whether the distributed plans are right; for small data only.
"""

from __future__ import annotations

from tracerules.spec import DEFAULT, Activity, Category, Config, Numeric, Trace


def _q(name: str) -> str:
    return '"' + name.replace('"', '""') + '"'


def _s(text: str) -> str:
    return "'" + text.replace("'", "''") + "'"


def _x(f) -> str:
    return f"CAST({_q(f.name)} AS DOUBLE)"


def _spike(f: Numeric) -> str | None:
    return None if f.zero is None else f"abs({_x(f)}) <= {f.eps!r}"


def _edges(f: Numeric) -> str:
    if f.method == "width":
        cut = [f"min({_x(f)}) + (max({_x(f)}) - min({_x(f)})) * {float(k)!r} / {float(f.bins)!r}" for k in range(1, f.bins)]
        return f"[{', '.join(cut)}]"
    where = f" FILTER (WHERE NOT ({_spike(f)}))" if f.zero is not None and f.edges != "all" else ""
    return f"quantile_cont({_x(f)}, [{', '.join(repr(k / f.bins) for k in range(1, f.bins))}]){where}"


def _item(f) -> str:
    if isinstance(f, Numeric):
        edge = _q(f"e_{f.name}")
        number = " + ".join(["1", *[f"CASE WHEN {_x(f)} >= {edge}[{k}] THEN 1 ELSE 0 END" for k in range(1, f.bins)]])
        spike = f"WHEN {_spike(f)} THEN {_s(f'{f.name} = {f.zero}')} " if f.zero is not None else ""
        return f"CASE WHEN {_q(f.name)} IS NULL THEN NULL {spike}ELSE {_s(f'{f.name} = Bin')} || CAST({number} AS VARCHAR) END"
    if isinstance(f, Category):
        x = f"CAST(jobs.{_q(f.name)} AS VARCHAR)"
        if f.families:
            x = f"CASE {' '.join(f'WHEN {x} = {_s(k)} THEN {_s(v)}' for k, v in f.families)} ELSE {x} END"
        if f.min_share:
            x = f"CASE WHEN {x} IS NULL OR (SELECT count(*) FROM jobs j WHERE CAST(j.{_q(f.name)} AS VARCHAR) = {x}) >= {f.min_share!r} * (SELECT count({_q(f.name)}) FROM jobs) THEN {x} ELSE {_s(f.other)} END"
        if f.missing is not None:
            x = f"coalesce({x}, {_s(f.missing)})"
        return f"{_s(f.name + ' = ')} || {x}"
    return f"(SELECT {_s(f.name + ' = ')} || a.class FROM {_q('act_' + f.name)} a WHERE a.value = jobs.{_q(f.name)})"


def activity(f: Activity, source: str = "jobs") -> str:
    n = _q(f.name)
    bottom = f"WHEN through <= {f.bottom!r} * total THEN {_s(f.labels[1])} " if f.bottom else ""
    return f"""SELECT value, n, CASE WHEN before < {f.top!r} * total THEN {_s(f.labels[0])} {bottom}END AS class FROM (
  SELECT value, n, sum(n) OVER (ORDER BY n DESC, value ROWS BETWEEN UNBOUNDED PRECEDING AND CURRENT ROW) - n AS before,
         sum(n) OVER (ORDER BY n, value ROWS BETWEEN UNBOUNDED PRECEDING AND CURRENT ROW) AS through, sum(n) OVER () AS total
  FROM (SELECT {n} AS value, count(*) AS n FROM {source} WHERE {n} IS NOT NULL GROUP BY {n}))"""


def steps(trace: Trace, config: Config = DEFAULT, keyword: str | None = None, conditions: tuple[int, ...] = (1, 2, 3, 4)) -> list[tuple[str, str]]:
    numeric = [f for f in trace.features if isinstance(f, Numeric)]
    ctes = [("jobs", trace.jobs_sql)]
    ctes += [(_q(f"act_{f.name}"), activity(f)) for f in trace.features if isinstance(f, Activity)]
    ctes.append(("e", "SELECT " + ", ".join(f"{_edges(f)} AS {_q('e_' + f.name)}" for f in numeric) + " FROM jobs"))
    ctes.append(("items", "\nUNION ALL\n".join(f"SELECT job_id, {_item(f)} AS item, {_s(f.name)} AS feature FROM jobs, e" for f in trace.features)))
    ctes.append(("total", "SELECT count(*) AS n FROM jobs"))
    over = "FALSE" if config.max_item_share is None else f"count(*) * {config.max_item_share[1]} > {config.max_item_share[0]} * max(total.n)"
    if config.protect:
        over = f"({over}) AND item NOT IN ({', '.join(map(_s, config.protect))})"
    ctes.append(("dict0", f"SELECT item, feature, count(*) AS n, CAST(count(*) AS DOUBLE) / CAST(max(total.n) AS DOUBLE) AS share, {over} AS dropped FROM items, total WHERE item IS NOT NULL GROUP BY item, feature"))
    ctes.append(("dict", "SELECT item, feature, n, share, dropped, CASE WHEN dropped THEN 'in too many jobs' END AS reason, CASE WHEN NOT dropped THEN row_number() OVER (PARTITION BY dropped ORDER BY item) - 1 END AS item_id FROM dict0"))
    num, den = config.min_support
    often = f"count(*) * {den} >= {num} * max(total.n)"
    ctes.append(("p1", f"SELECT job_id, item_id AS i1 FROM items JOIN dict USING (item), total WHERE NOT dropped AND dict.n * {den} >= {num} * total.n"))
    ctes.append(("f1", "SELECT i1, count(*) AS cnt FROM p1 GROUP BY i1"))
    for k in range(2, config.max_len + 1):
        old = ", ".join(f"a.i{j}" for j in range(1, k))
        cols = ", ".join(f"i{j}" for j in range(1, k + 1))
        ctes.append((f"c{k}", f"SELECT a.job_id, {old}, b.i1 AS i{k} FROM p{k - 1} a JOIN p1 b ON a.job_id = b.job_id AND b.i1 > a.i{k - 1}"))
        ctes.append((f"f{k}", f"SELECT {cols}, count(*) AS cnt FROM c{k}, total GROUP BY {cols} HAVING {often}"))
        if k < config.max_len:
            ctes.append((f"p{k}", f"SELECT c.* FROM c{k} c JOIN f{k} f ON {' AND '.join(f'c.i{j} = f.i{j}' for j in range(1, k + 1))}"))
    sets = " UNION ALL ".join(f"SELECT [{', '.join(f'i{j}' for j in range(1, k + 1))}] AS ids, {k} AS k, cnt FROM f{k}" for k in range(1, config.max_len + 1))
    ctes.append(("names", "SELECT list(item ORDER BY item_id) AS names FROM dict WHERE NOT dropped"))
    ctes.append(("itemsets", f"SELECT list_transform(ids, lambda i: names[i + 1]) AS itemset, k, cnt FROM ({sets}), names"))
    ctes.append(("keyed", "SELECT itemset, array_to_string(itemset, '|') AS side, k, cnt FROM itemsets"))
    about = f"AND list_contains(itemset, {_s(keyword)})" if keyword else ""
    side = lambda bit: f"list_filter(itemset, lambda x, i: ((m >> (i - 1)) & 1) = {bit})"
    ctes.append(("halves", f"SELECT {side(1)} AS antecedent, {side(0)} AS consequent, cnt AS n_xy FROM (SELECT itemset, cnt, unnest(range(1, (1 << k) - 1)) AS m FROM itemsets WHERE k > 1 {about})"))
    role = f"CASE WHEN list_contains(consequent, {_s(keyword)}) THEN 'C' WHEN list_contains(antecedent, {_s(keyword)}) THEN 'A' END" if keyword else "CAST(NULL AS VARCHAR)"
    (ln, ld), (cn, cd) = config.min_lift, config.min_confidence
    ctes.append(("rules", f"""SELECT array_to_string(antecedent, '|') AS x, array_to_string(consequent, '|') AS y, antecedent, consequent, {role} AS role,
  n_xy, a.cnt AS n_x, b.cnt AS n_y, total.n AS n, n_xy / CAST(total.n AS DOUBLE) AS support, n_xy / CAST(a.cnt AS DOUBLE) AS confidence,
  CAST(total.n AS DOUBLE) * n_xy / (CAST(a.cnt AS DOUBLE) * b.cnt) AS lift
FROM halves JOIN keyed a ON a.side = array_to_string(antecedent, '|') JOIN keyed b ON b.side = array_to_string(consequent, '|'), total
WHERE CAST(total.n AS HUGEINT) * n_xy * {ld} >= CAST(a.cnt AS HUGEINT) * b.cnt * {ln} AND n_xy * {cd} >= a.cnt * {cn}"""))
    if keyword:
        ctes += pruning(config, conditions)
    return ctes


def pruning(config: Config, conditions: tuple[int, ...]) -> list[tuple[str, str]]:
    part = "list_filter({0}, lambda v, i: ((m >> (i - 1)) & 1) = 1)"
    pairs = []
    for side, nested, same, count in (("antecedent", "x", "y", "n_x"), ("consequent", "y", "x", "n_y")):
        pairs.append(f"""SELECT '{side}' AS side, g.role, s.x || ' => ' || s.y AS short_id, g.x || ' => ' || g.y AS long_id, s.n_xy AS s_xy, s.{count} AS s_n, g.n_xy AS g_xy, g.{count} AS g_n,
  len(s.antecedent) + len(s.consequent) AS short_size, len(g.antecedent) + len(g.consequent) AS long_size
FROM (SELECT *, array_to_string({part.format(side)}, '|') AS part FROM (SELECT *, unnest(range(1, (1 << len({side})) - 1)) AS m FROM rules WHERE len({side}) > 1)) g
JOIN rules s ON s.{same} = g.{same} AND s.{nested} = g.part AND s.role = g.role""")
    (ln, ld), (sn, sd) = config.c_lift, config.c_supp
    h = lambda a, b, n, d: f"CAST({a}_xy AS HUGEINT) * {b}_n * {n} >= CAST({b}_xy AS HUGEINT) * {a}_n * {d}"
    holds_s, holds_g, enough = h("s", "g", ln, ld), h("g", "s", ln, ld), f"g_xy * {sn} >= s_xy * {sd}"
    condition = "CASE WHEN side = 'antecedent' THEN CASE WHEN role = 'C' THEN 1 ELSE 4 END ELSE CASE WHEN role = 'C' THEN 3 ELSE 2 END END"
    outcome = f"CASE WHEN condition <> 2 AND {holds_s} THEN 'drop_long' WHEN condition = 1 AND {enough} THEN 'drop_short' WHEN condition = 2 AND NOT ({holds_g}) THEN 'drop_long' WHEN condition = 2 AND {enough} THEN 'drop_short' END"
    out = [("pairs", "\nUNION ALL\n".join(pairs))]
    out.append(("judged", f"SELECT * FROM (SELECT *, {outcome} AS outcome FROM (SELECT *, {condition} AS condition FROM pairs)) WHERE outcome IS NOT NULL AND condition IN ({', '.join(map(str, (*conditions, 0)))})"))
    out.append(("verdicts", "SELECT CASE WHEN outcome = 'drop_long' THEN long_id ELSE short_id END AS rule_id, condition, outcome, CASE WHEN outcome = 'drop_long' THEN short_id ELSE long_id END AS witness_id, long_size - short_size AS gap, short_size FROM judged"))
    out.append(("kept", "SELECT * FROM rules WHERE x || ' => ' || y NOT IN (SELECT rule_id FROM verdicts)"))
    return out


def stepwise(config: Config) -> list[tuple[str, str]]:
    """The passes of stepwise pruning, one table of live rules after the other; the last is ``live``."""
    out, at = [("live0", "SELECT x || ' => ' || y AS rule_id FROM rules")], 0
    for gap in range(1, config.max_len - 1):
        for size in range(2, config.max_len):
            if size + gap <= config.max_len:
                out.append((f"live{at + 1}", f"SELECT rule_id FROM live{at} WHERE rule_id NOT IN (SELECT v.rule_id FROM verdicts v JOIN live{at} w ON w.rule_id = v.witness_id WHERE v.gap = {gap} AND v.short_size = {size})"))
                at += 1
    return [*out, ("live", f"SELECT rule_id FROM live{at}")]


def rescue() -> list[tuple[str, str]]:
    """``stays``: the rules that stay, and of every group without one the rule with the highest lift."""
    ties = "SELECT rule_id AS a, witness_id AS b FROM verdicts UNION SELECT witness_id, rule_id FROM verdicts"
    alive = "SELECT x || ' => ' || y AS rule_id FROM kept"
    reached = "WITH RECURSIVE r(rule_id) AS (SELECT rule_id FROM alive UNION SELECT b FROM r JOIN ties ON a = rule_id) SELECT rule_id FROM r"
    lost = "SELECT DISTINCT rule_id FROM verdicts WHERE rule_id NOT IN (SELECT rule_id FROM reached)"
    grouped = """SELECT rule_id, min(root) AS root FROM (
  WITH RECURSIVE g(rule_id, root) AS (SELECT rule_id, rule_id FROM lost UNION SELECT b, root FROM g JOIN ties ON a = rule_id) SELECT * FROM g) GROUP BY rule_id"""
    best = """SELECT rule_id FROM (
  SELECT rule_id, row_number() OVER (PARTITION BY root ORDER BY round(lift, 9) DESC, n_xy DESC, rule_id) AS place
  FROM grouped JOIN rules ON x || ' => ' || y = rule_id) WHERE place = 1"""
    stays = "SELECT rule_id FROM alive UNION ALL SELECT rule_id FROM best"
    return [("ties", ties), ("alive", alive), ("reached", reached), ("lost", lost), ("grouped", grouped), ("best", best), ("stays", stays)]


def query(ctes: list[tuple[str, str]], last: str) -> str:
    """Only the steps that ``last`` needs are kept, in order."""
    import re

    need, out = last, []
    for name, body in reversed(ctes):
        if re.search(rf"(?<![\w.]){re.escape(name)}(?!\w)", need):
            out.append(f"{name} AS MATERIALIZED ({body})")
            need += " " + body
    return "WITH " + ",\n".join(reversed(out)) + "\n" + last
