"""Pieces of SQL that the oracle queries share: the same definitions by self-joins, for DuckDB."""

from __future__ import annotations

import math

from ..sources.profiles import Profile


def confidence(counts: list[str], kind: str = "entropy") -> str:
    total = "(" + " + ".join(counts) + ")"
    if kind == "majority":
        return f"round(greatest({', '.join(counts)}) * 1.0 / {total}, 9)"
    part = " + ".join(f"CASE WHEN {c} > 0 THEN -({c} * 1.0 / {total}) * ln({c} * 1.0 / {total}) ELSE 0 END" for c in counts)
    return f"round(1 - ({part}) / {math.log(len(counts))!r}, 9)"


def bound(a: str, b: str, kind: str = "entropy") -> str:
    small = f"greatest(0, least({a}, {b}) - ({a} + {b} - (SELECT ms FROM s)))"
    return confidence([f"greatest({a}, {b})", small], kind)


def base(profile: Profile, share: float, classes: tuple[str, str] = ("Multiple", "Single"), levels: int = 3) -> str:
    """CTEs: p profile, tr train, u terms, s threshold, t all terms, d dictionary, x tokens, f1..f3 frequent patterns."""
    a, b = classes
    columns = ", ".join(profile.attributes)
    return f"""
WITH p AS MATERIALIZED ({profile.duck}),
tr AS (SELECT * FROM p WHERE is_train AND cls IN ('{a}', '{b}')),
u AS MATERIALIZED (SELECT tuple_id, cls, attr, value FROM (UNPIVOT (SELECT tuple_id, cls, {columns} FROM tr) ON {columns} INTO NAME attr VALUE value)),
s AS MATERIALIZED (SELECT greatest(1, CAST(ceil(round({share} * count(*), 6)) AS BIGINT)) AS ms FROM tr),
t AS MATERIALIZED (SELECT attr, value, CAST(sum(CASE WHEN cls = '{a}' THEN 1 ELSE 0 END) AS BIGINT) AS n_0, CAST(sum(CASE WHEN cls = '{b}' THEN 1 ELSE 0 END) AS BIGINT) AS n_1, count(*) AS supp FROM u GROUP BY attr, value),
d AS MATERIALIZED (SELECT *, row_number() OVER (ORDER BY supp DESC, attr, value) - 1 AS token FROM t WHERE supp >= (SELECT ms FROM s)),
x AS MATERIALIZED (SELECT tuple_id, cls, token FROM u JOIN d USING (attr, value))""" + "".join(_frequent(k, a, b) for k in range(1, levels + 1))


def _frequent(k: int, a: str, b: str) -> str:
    names = [f"a{i}" for i in range(1, k + 1)]
    tables = "x x1" + "".join(f" JOIN x x{i} ON x{i}.tuple_id = x1.tuple_id AND x{i}.token > x{i - 1}.token" for i in range(2, k + 1))
    columns = ", ".join(f"x{i}.token AS a{i}" for i in range(1, k + 1))
    return f""",
f{k} AS MATERIALIZED (SELECT {columns}, CAST(sum(CASE WHEN x1.cls = '{a}' THEN 1 ELSE 0 END) AS BIGINT) AS n_0,
  CAST(sum(CASE WHEN x1.cls = '{b}' THEN 1 ELSE 0 END) AS BIGINT) AS n_1, count(*) AS supp FROM {tables} GROUP BY {', '.join(names)} HAVING count(*) >= (SELECT ms FROM s))"""


def texts(k: int) -> str:
    """A pattern's terms in order of attribute."""
    items = ", ".join(f"(SELECT attr || '=' || value FROM d WHERE token = a{i})" for i in range(1, k + 1))
    return f"array_to_string(list_sort([{items}]), ' & ')"


def chain(profile: Profile, options, depth: int) -> str:
    """The level loop for any number of classes, as CTEs down to ``depth`` levels (a level with nothing to grow is empty).

    Patterns are ascending lists of tokens, counters a row per pattern and class. Of each level k: made{k}
    (pat, cls, n) what occurs, m{k} (pat, supp, conf, bound) what is frequent, open{k} what may grow, dep{k} and
    gone{k} (dependent refinements, retired tokens), alive{k}, and held{k} (tuple_id, pat) who holds what is alive.
    """
    columns = ", ".join(profile.attributes)
    quoted = ", ".join(f"'{c}'" for c in profile.classes)
    known = f" AND cls IN ({quoted})" if profile.classes else ""
    classes = str(len(profile.classes)) if profile.classes else "(SELECT count(DISTINCT cls) FROM p)"
    good, ratio = options.min_conf, options.min_dep_ratio
    ms = f"greatest(1, CAST(ceil(round({options.min_supp} * count(*), 6)) AS BIGINT))" if options.min_supp < 1 else f"any_value({int(options.min_supp)})"
    out = f"""
WITH pk AS MATERIALIZED (SELECT * EXCLUDE (tuple_id), tuple_id AS key, row_number() OVER () AS tuple_id FROM ({profile.duck})),
p AS MATERIALIZED (SELECT * EXCLUDE (key) FROM pk),
tr AS MATERIALIZED (SELECT * FROM p WHERE is_train{known}),
s AS MATERIALIZED (SELECT {ms} AS ms, {classes} AS m FROM tr),
u AS MATERIALIZED (SELECT tuple_id, cls, attr, value FROM (UNPIVOT (SELECT tuple_id, cls, {columns} FROM tr) ON {columns} INTO NAME attr VALUE value)),
t AS MATERIALIZED (SELECT attr, value, count(*) AS supp FROM u GROUP BY attr, value),
d AS MATERIALIZED (SELECT *, row_number() OVER (ORDER BY supp DESC, attr, value) - 1 AS token FROM t WHERE supp >= (SELECT ms FROM s)),
x AS MATERIALIZED (SELECT tuple_id, cls, token FROM u JOIN d USING (attr, value)),
made1 AS MATERIALIZED (SELECT [token] AS pat, cls, count(*) AS n FROM x GROUP BY token, cls)"""
    for k in range(1, depth + 1):
        if k == 2:
            out += """,
grown2 AS MATERIALIZED (SELECT f.tuple_id, [f.pat[1], g.pat[1]] AS pat FROM held1 f JOIN held1 g ON g.tuple_id = f.tuple_id AND g.pat[1] > f.pat[1])"""
        elif k > 2:
            parts = " ".join(f"AND list_concat(pat[1:{i - 1}], pat[{i + 1}:{k}]) IN (SELECT pat FROM alive{k - 1})" for i in range(1, k - 1))
            out += f""",
want{k} AS MATERIALIZED (SELECT pat FROM (SELECT list_append(a.pat, b.pat[{k - 1}]) AS pat FROM alive{k - 1} a JOIN alive{k - 1} b ON a.pat[1:{k - 2}] = b.pat[1:{k - 2}] AND a.pat[{k - 1}] < b.pat[{k - 1}]) WHERE true {parts}),
grown{k} AS MATERIALIZED (SELECT f.tuple_id, w.pat FROM held{k - 1} f JOIN want{k} w ON w.pat[1:{k - 1}] = f.pat JOIN x ON x.tuple_id = f.tuple_id AND x.token = w.pat[{k}])"""
        if k > 1:
            out += f",\nmade{k} AS MATERIALIZED (SELECT pat, cls, count(*) AS n FROM grown{k} JOIN tr USING (tuple_id) GROUP BY pat, cls)"
        out += f",\nm{k} AS MATERIALIZED ({rated(f'made{k}', options.kind)})"
        stay = f"conf < {good}" if options.stop_at_confident else "true"
        keep = f"bound >= {good}" if options.use_cub else "true"
        out += f",\nopen{k} AS MATERIALIZED (SELECT * FROM m{k} WHERE {stay} AND {keep})"
        uncut = f"open{k}"
        if k > 1 and ratio < 1:
            out += f""",
dep{k} AS MATERIALIZED (SELECT o.pat, o.pat[i] AS y, o.supp FROM (SELECT *, unnest(range(1, {k + 1})) AS i FROM open{k}) o JOIN alive{k - 1} r ON r.pat = list_concat(o.pat[1:i - 1], o.pat[i + 1:{k}]) WHERE o.supp * 1.0 / r.supp > {ratio}),
uncut{k} AS MATERIALIZED (SELECT * FROM open{k} WHERE pat NOT IN (SELECT pat FROM dep{k}))"""
            uncut = f"uncut{k}"
            if options.equivalence == "rarer":
                out += f",\ngone{k} AS MATERIALIZED (SELECT DISTINCT y FROM dep{k} JOIN d ON token = y WHERE y = pat[{k}] AND dep{k}.supp * 1.0 / d.supp > {ratio})"
        free = f" WHERE NOT list_has_any(pat, (SELECT coalesce(list(y), []) FROM gone{k}))" if f"gone{k} AS" in out else ""
        out += f",\nalive{k} AS MATERIALIZED (SELECT * FROM {uncut}{free})"
        if k < depth:
            held = "SELECT tuple_id, [token] AS pat FROM x" if k == 1 else f"SELECT * FROM grown{k}"
            out += f",\nheld{k} AS MATERIALIZED (SELECT * FROM ({held}) h SEMI JOIN alive{k} a ON a.pat = h.pat)"
    return out


def rated(made: str, kind: str) -> str:
    """Support, confidence and bound of the frequent patterns of ``made`` (pat, cls, n): the bound fills the least support, largest classes first."""
    part = "CASE WHEN {0} > 0 THEN -{0} * ln({0}) ELSE 0 END"
    share, best = "(n * 1.0 / supp)", "(greatest(0, least(n, ms - used)) * 1.0 / ms)"
    value = {"entropy": f"round(1 - sum({part.format('{x}')}) / ln(m), 9)", "majority": "round(max({x}), 9)"}[kind]
    return f"""SELECT pat, CAST(supp AS BIGINT) AS supp, {value.format(x=share)} AS conf, {value.format(x=best)} AS bound FROM (
  SELECT *, sum(n) OVER (PARTITION BY pat) AS supp, coalesce(sum(n) OVER (PARTITION BY pat ORDER BY n DESC, cls ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING), 0) AS used FROM {made}), s
  WHERE supp >= ms GROUP BY pat, supp, m"""


def patterns(options, depth: int, keep: str = "conf >= {c}", name: str = "r") -> str:
    """CTE ``name`` (pat, len, supp, conf, bound, pattern_text) after ``chain``: the confident patterns, or those of
    another condition, without the ones that a retired token spoils."""
    where = keep.format(c=options.min_conf)
    found = " UNION ALL ".join(f"SELECT pat, {k} AS len, supp, conf, bound FROM m{k} WHERE {where}" for k in range(1, depth + 1))
    gone = ""
    if options.min_dep_ratio < 1 and options.equivalence == "rarer":
        gone = " WHERE NOT list_has_any(pat, (SELECT coalesce(list(y), []) FROM (" + " UNION ALL ".join(f"SELECT y FROM gone{k}" for k in range(2, depth + 1)) + ")))"
    return f""",
{name}_raw AS MATERIALIZED (SELECT * FROM ({found}){gone}),
{name} AS MATERIALIZED (SELECT r.*, v.pattern_text FROM {name}_raw r JOIN (
  SELECT pat, array_to_string(list_sort(list(attr || '=' || value)), ' & ') AS pattern_text FROM (SELECT pat, unnest(pat) AS token FROM {name}_raw) JOIN d USING (token) GROUP BY pat) v ON v.pat = r.pat)"""


def rules(profile: Profile, options, depth: int, keep: str = "conf >= {c}", name: str = "r") -> str:
    """The same for two classes, with the counters n_0 and n_1."""
    made = " UNION ALL ".join(f"SELECT pat, n FROM made{k} WHERE cls = '{profile.classes[0]}'" for k in range(1, depth + 1))
    return patterns(options, depth, keep, f"{name}_named") + f""",
{name} AS MATERIALIZED (SELECT q.*, CAST(coalesce(c.n, 0) AS BIGINT) AS n_0, CAST(supp - coalesce(c.n, 0) AS BIGINT) AS n_1 FROM {name}_named q LEFT JOIN ({made}) c ON c.pat = q.pat)"""


def met(source: str, name: str) -> str:
    """CTE: hold-out tuples with each pattern of ``source`` that covers them, met by its last token."""
    return f"{name} AS MATERIALIZED (SELECT hl.tuple_id, r.* FROM {source} r JOIN hx ON hx.token = r.pat[-1] JOIN hl ON hl.tuple_id = hx.tuple_id AND list_has_all(hl.tokens, r.pat))"


def best(source: str) -> str:
    return f"SELECT * FROM (SELECT *, row_number() OVER (PARTITION BY tuple_id ORDER BY conf DESC, supp DESC, len, pat) AS place FROM {source}) WHERE place = 1"


MAJORITY_CLASS = "(SELECT cls FROM tr GROUP BY cls ORDER BY count(*) DESC, cls LIMIT 1)"


def scored(default: str = MAJORITY_CLASS) -> str:
    """CTE sc: hold-out tuples with predicted class, confidence and origin, from r. ``key`` names the tuple in its relation."""
    return f""",
h AS MATERIALIZED (SELECT tuple_id, key, cls FROM pk WHERE NOT is_train),
hx AS MATERIALIZED (SELECT v.tuple_id, token FROM (SELECT tuple_id, attr, value FROM (UNPIVOT (SELECT * EXCLUDE (cls, is_train, key) FROM pk WHERE NOT is_train) ON * EXCLUDE (tuple_id) INTO NAME attr VALUE value)) v JOIN d USING (attr, value)),
hl AS MATERIALIZED (SELECT tuple_id, list(token) AS tokens FROM hx GROUP BY tuple_id),
{met('r', 'met')},
top AS ({best('met')}),
sc AS MATERIALIZED (SELECT h.key AS tuple_id, h.tuple_id AS place, h.cls, CASE WHEN top.tuple_id IS NULL THEN {default} WHEN n_0 >= n_1 THEN 'Multiple' ELSE 'Single' END AS pred,
  conf, CASE WHEN top.tuple_id IS NULL THEN 'default' ELSE 'rule' END AS origin FROM h LEFT JOIN top ON top.tuple_id = h.tuple_id)"""


def level_log(profile: Profile, options, depth: int) -> str:
    """The miner's log: what each level creates, cuts and keeps."""
    out, good = chain(profile, options, depth), options.min_conf
    logs = []
    for k in range(1, depth + 1):
        n = lambda t, where="": f"(SELECT count(*) FROM {t}{' WHERE ' + where if where else ''})"
        made = "(SELECT count(*) FROM t)" if k == 1 else f"(SELECT count(DISTINCT pat) FROM made{k})"
        cub = n(f"m{k}", f"conf < {good} AND bound < {good}") if options.use_cub else "0"
        uncut = f"uncut{k}" if f"uncut{k} AS" in out else f"open{k}"
        log = f"SELECT {k} AS level, {made} AS created, {made} - {n(f'm{k}')} AS ms, {n(f'm{k}', f'conf >= {good}')} AS harvested, {cub} AS cub, {n(f'open{k}')} - {n(uncut)} AS td, {n(uncut)} - {n(f'alive{k}')} AS retired, {n(f'alive{k}')} AS alive"
        # a level is logged if the one before left two patterns at least
        logs.append(log + (f" WHERE (SELECT count(*) FROM alive{k - 1}) >= 2" if k > 1 else ""))
    names = "created ms harvested cub td retired alive".split()
    return out + "\nSELECT CAST(level AS INTEGER) AS level, " + ", ".join(f"CAST({c} AS BIGINT) AS {c}" for c in names) + " FROM (" + "\nUNION ALL ".join(logs) + ")"
