"""DuckDB text for the relational steps and for fixed numbers of model rounds."""

from __future__ import annotations

from collections.abc import Sequence

T, SEED, ROUNDS, X = 4, 7, 3, 0.1
#: Predecessors that a core word must exceed, by the number of documents.
LEAST = "(SELECT CASE WHEN count(*) < 1000 THEN 50 WHEN count(*) < 10000 THEN 100 ELSE 200 END FROM documents)"


def with_(*ctes: str, select: str) -> str:
    return "WITH " + ",\n".join(c.strip().rstrip(",") for c in ctes if c) + "\n" + select


TOK = r"tok AS (SELECT doc_id, lang, regexp_extract_all(lower(coalesce(text, '')), '\p{L}+') AS w FROM documents)"
WORD_EDGES = "we AS MATERIALIZED (SELECT src, dst, count(*) AS times FROM (SELECT w[i] AS src, w[i + 1] AS dst FROM (SELECT w, unnest(range(1, len(w))) AS i FROM tok)) WHERE src <> dst GROUP BY src, dst)"
KINDS = """kinds AS MATERIALIZED (SELECT a.src, a.dst, CASE WHEN b.src IS NULL THEN 'weak' ELSE 'strong' END AS kind, CASE WHEN b.src IS NULL THEN 1.0 ELSE 11.0 END::DOUBLE AS w
  FROM we a LEFT JOIN we b ON a.src = b.dst AND a.dst = b.src)"""
CORE = f"core AS MATERIALIZED (SELECT dst AS actor, count(DISTINCT src) AS score FROM we GROUP BY dst HAVING count(DISTINCT src) > {LEAST})"
NET = """net AS MATERIALIZED (SELECT least(src, dst) AS src, greatest(src, dst) AS dst, sum(w) AS w FROM kinds
  WHERE src IN (SELECT actor FROM core) AND dst IN (SELECT actor FROM core) GROUP BY ALL)"""
DOC_WORDS = "dw AS MATERIALIZED (SELECT doc_id AS doc, actor, count(*)::DOUBLE AS n FROM (SELECT doc_id, unnest(w) AS actor FROM tok) WHERE actor IN (SELECT actor FROM core) GROUP BY ALL)"
TRUTH = """truth AS MATERIALIZED (SELECT actor, grp FROM (SELECT actor, arg_min(lang, (-df, lang)) AS grp, max(df) AS top, sum(df) AS alls FROM
  (SELECT actor, lang, count(*) AS df FROM (SELECT lang, unnest(list_distinct(w)) AS actor FROM tok WHERE lang IS NOT NULL) WHERE actor IN (SELECT actor FROM core) GROUP BY ALL) GROUP BY actor) WHERE top >= 0.8 * alls)"""
W2 = (TOK, WORD_EDGES, KINDS, CORE, NET, DOC_WORDS)


def z(fmt: str, t: int = T, sep: str = ", ") -> str:
    return sep.join(fmt.format(z=i) for i in range(t))


def hash_unit(role: str, key: str, i: int, seed: int = SEED) -> str:
    return f"(1 + ('0x' || substr(md5(concat_ws('|', '{role}', CAST({key} AS VARCHAR), '{i}', '{seed}')), 1, 8))::BIGINT % 1000) / 1000.0::DOUBLE"


def start(assoc: str, t: int = T, name: str = "", seed: int = SEED) -> str:
    """theta and phi before the first round."""
    d = ", ".join(f"{hash_unit('d', 'doc', i, seed)} AS z{i}" for i in range(t))
    a = ", ".join(f"{hash_unit('a', 'actor', i, seed)} AS z{i}" for i in range(t))
    return f"""td{name} AS (SELECT doc, {d} FROM (SELECT DISTINCT doc FROM {assoc})), ta{name} AS (SELECT actor, {a} FROM (SELECT DISTINCT actor FROM {assoc})),
theta{name}0 AS MATERIALIZED (SELECT doc, {z('z{z} / (' + z('z{z}', t, ' + ') + ') AS z{z}', t)} FROM td{name}),
phi{name}0 AS MATERIALIZED (SELECT actor, {z('z{z} / sum(z{z}) OVER () AS z{z}', t)} FROM ta{name})"""


def e_step(out: str, assoc: str, theta: str, phi: str, t: int = T) -> str:
    mix = z("d.z{z} * p.z{z}", t, " + ")
    return f"{out} AS MATERIALIZED (SELECT doc, actor, n, mix, {z('CASE WHEN mix <> 0 THEN j{z} / mix ELSE 0 END AS z{z}', t)} FROM (SELECT a.doc, a.actor, a.n, {mix} AS mix, {z('d.z{z} * p.z{z} AS j{z}', t)} FROM {assoc} a JOIN {theta} d ON a.doc = d.doc JOIN {phi} p ON a.actor = p.actor))"


def rows(out: str, of: str, key: str, t: int = T) -> str:
    s = z("z{z}", t, " + ")
    return f"{out} AS MATERIALIZED (SELECT {key}, {z('CASE WHEN ' + s + ' <> 0 THEN z{z} / (' + s + ') ELSE 0 END AS z{z}', t)} FROM {of})"


def columns(out: str, of: str, key: str, t: int = T) -> str:
    return f"{out} AS MATERIALIZED (SELECT {key}, {z('CASE WHEN s{z} <> 0 THEN z{z} / s{z} ELSE 0 END AS z{z}', t)} FROM {of}, (SELECT {z('sum(z{z}) AS s{z}', t)} FROM {of}))"


def counts(out: str, resp: str, key: str, t: int = T, add: float = 0) -> str:
    return f"{out} AS MATERIALIZED (SELECT {key}, {z(f'sum(n * z{{z}}) + {add} AS z{{z}}', t)} FROM {resp} GROUP BY {key})"


def walk(out: str, psi: str, net: str, x: float, t: int = T) -> str:
    return f"""{out} AS MATERIALIZED (SELECT p.actor, {z('CASE WHEN m.w > 0 THEN ' + str(x) + ' * p.z{z} + ' + str(round(1 - x, 12)) + ' * m.q{z} / m.w ELSE p.z{z} END AS z{z}', t)} FROM {psi} p LEFT JOIN
  (SELECT e.src AS actor, sum(e.w) AS w, {z('sum(e.w * y.z{z}) AS q{z}', t)} FROM (SELECT src, dst, w FROM {net} UNION ALL SELECT dst, src, w FROM {net}) e JOIN {psi} y ON y.actor = e.dst GROUP BY e.src) m ON m.actor = p.actor)"""


def em(assoc: str, rounds: int = ROUNDS, t: int = T, x: float | None = None, net: str = "net", name: str = "", seed: int = SEED, prior: tuple[float, float] = (0, 0), tries: int | None = None) -> str:
    """Rounds of the topic model; with ``x`` below 1 each is followed by one walk, or by as many of ``tries`` as lower the objective. Gives theta{r}, phi{r}, psi{r}, cnt{r}."""
    out = [start(assoc, t, name, seed)]
    for r in range(1, rounds + 1):
        out += [e_step(f"resp{name}{r}", assoc, f"theta{name}{r - 1}", f"phi{name}{r - 1}", t), counts(f"cnt{name}{r}", f"resp{name}{r}", "actor", t, prior[1]), counts(f"cntd{name}{r}", f"resp{name}{r}", "doc", t, prior[0]), rows(f"theta{name}{r}", f"cntd{name}{r}", "doc", t)]
        if x is None or x == 1:
            out += [rows(f"psi{name}{r}", f"cnt{name}{r}", "actor", t), columns(f"phi{name}{r}", f"cnt{name}{r}", "actor", t)]
        else:
            out += [rows(f"free{name}{r}", f"cnt{name}{r}", "actor", t), descent(f"psi{name}{r}", f"free{name}{r}", f"cnt{name}{r}", net, x, tries, t) if tries else walk(f"psi{name}{r}", f"free{name}{r}", net, x, t), back(f"back{name}{r}", f"psi{name}{r}", f"cnt{name}{r}", t), columns(f"phi{name}{r}", f"back{name}{r}", "actor", t)]
    return ",\n".join(out)


def back(out: str, psi: str, cnt: str, t: int = T) -> str:
    return f"{out} AS MATERIALIZED (SELECT s.actor, {z('s.z{z} * (' + z('c.z{z}', t, ' + ') + ') AS z{z}', t)} FROM {psi} s JOIN {cnt} c ON c.actor = s.actor)"


def descent(out: str, free: str, cnt: str, net: str, x: float, tries: int, t: int = T) -> str:
    """The last of at most ``tries`` walks up to which each one lowers the objective."""
    made, values, every = [], [], []
    for k in range(tries + 1):
        psi = f"{out}_w{k}" if k else free
        if k:
            made.append(walk(psi, f"{out}_w{k - 1}" if k > 1 else free, net, x, t))
        made += [back(f"{out}_b{k}", psi, cnt, t), columns(f"{out}_f{k}", f"{out}_b{k}", "actor", t)]
        values.append(f"SELECT {k} AS k, -{x} * (SELECT sum({z('CASE WHEN c.z{z} > 0 THEN c.z{z} * ln(f.z{z}) ELSE 0 END', t, ' + ')}) FROM {cnt} c JOIN {out}_f{k} f ON f.actor = c.actor) + {round(1 - x, 12)} * {penalty(net, psi, t)} AS v")
        every.append(f"SELECT {k} AS k, * FROM {psi}")
    made.append(f"{out}_v AS MATERIALIZED ({' UNION ALL '.join(values)})")
    made.append(f"{out}_k AS MATERIALIZED (SELECT coalesce(min(a.k), {tries}) AS k FROM {out}_v a JOIN {out}_v b ON b.k = a.k + 1 AND NOT b.v < a.v)")
    made.append(f"{out} AS MATERIALIZED (SELECT * EXCLUDE (k) FROM ({' UNION ALL '.join(every)}) WHERE k = (SELECT k FROM {out}_k))")
    return ",\n".join(made)


def newton(out: str, psi: str, cnt: str, net: str, x: float, steps: int = 40, damping: float = 0.5, t: int = T) -> str:
    """One sweep of the actor-wise stationarity, its multiplier found by halving (needs WITH RECURSIVE)."""
    y = round(1 - x, 12)
    root = lambda al, i: f"CASE WHEN {al} - s{i} > 0 THEN 2 * c{i} / ({al} - s{i} + sqrt(({al} - s{i}) ** 2 + 4 * a * c{i})) WHEN a > 0 THEN (sqrt(({al} - s{i}) ** 2 + 4 * a * c{i}) - ({al} - s{i})) / (2 * a) ELSE 'inf'::DOUBLE END"
    over = " + ".join(root("(lo + hi) / 2", i) for i in range(t)) + " > 1"
    best = f"greatest({z('s{z}', t)})" if t > 1 else "s0"
    return f"""{out}_m AS MATERIALIZED (SELECT p.actor, {z('p.z{z}', t)}, {y} * coalesce(m.w, 0) AS a, {z(f'{x} * c.z{{z}} AS c{{z}}', t)}, {z(f'{y} * coalesce(m.q{{z}}, 0) AS s{{z}}', t)} FROM {psi} p JOIN {cnt} c ON c.actor = p.actor LEFT JOIN
  (SELECT e.src AS actor, sum(e.w) AS w, {z('sum(e.w * y.z{z}) AS q{z}', t)} FROM (SELECT src, dst, w FROM {net} UNION ALL SELECT dst, src, w FROM {net}) e JOIN {psi} y ON y.actor = e.dst GROUP BY e.src) m ON m.actor = p.actor),
{out}_h(i, actor, lo, hi) AS (SELECT 0, actor, {best} - a * {t} - 1.0, {best} + {z('c{z}', t, ' + ')} + 1.0 FROM {out}_m UNION ALL
  SELECT i + 1, h.actor, CASE WHEN {over} THEN (lo + hi) / 2 ELSE lo END, CASE WHEN {over} THEN hi ELSE (lo + hi) / 2 END FROM {out}_h h JOIN {out}_m m ON m.actor = h.actor WHERE i < {steps}),
{out}_p AS MATERIALIZED (SELECT m.*, {', '.join(root('(lo + hi) / 2', i) + f' AS p{i}' for i in range(t))} FROM {out}_h h JOIN {out}_m m ON m.actor = h.actor WHERE i = {steps}),
{out} AS MATERIALIZED (SELECT actor, {z(f'{damping} * z{{z}} + {1 - damping} * p{{z}} / (' + z('p{z}', t, ' + ') + ') AS z{z}', t)} FROM {out}_p)"""


def loglik(assoc: str, theta: str, phi: str, t: int = T) -> str:
    return f"(SELECT sum(a.n * ln({z('d.z{z} * p.z{z}', t, ' + ')})) FROM {assoc} a JOIN {theta} d ON a.doc = d.doc JOIN {phi} p ON a.actor = p.actor)"


def penalty(net: str, psi: str, t: int = T) -> str:
    gap = z("(a.z{z} - b.z{z}) * (a.z{z} - b.z{z})", t, " + ")
    return f"(SELECT 0.5 * sum({gap}) FROM {net} e JOIN {psi} a ON a.actor = e.src JOIN {psi} b ON b.actor = e.dst)"


def rounded(cols: Sequence[str], digits: int = 6) -> str:
    return ", ".join(f"round({c}, {digits}) AS {c}" for c in cols)


def assignment(psi: str, t: int = T) -> str:
    best = f"greatest({z('z{z}', t)})"
    return f"(SELECT actor, CAST(CASE {' '.join(f'WHEN z{i} = {best} THEN {i}' for i in range(t))} END AS INT) AS community, {best} AS confidence FROM {psi})"


def scores(pred: str, truth: str = "truth") -> str:
    return f"""SELECT round(CASE WHEN f > 0 THEN b / f ELSE 0 END, 6) AS precision, round(CASE WHEN g > 0 THEN b / g ELSE 0 END, 6) AS recall, round(CASE WHEN b > 0 THEN 2 * b / (f + g) ELSE 0 END, 6) AS f1 FROM (
  SELECT count(*) FILTER (x.c = y.c AND x.grp = y.grp)::DOUBLE AS b, count(*) FILTER (x.c = y.c)::DOUBLE AS f, count(*) FILTER (x.grp = y.grp)::DOUBLE AS g
  FROM (SELECT t.actor, t.grp, p.community AS c FROM {truth} t LEFT JOIN {pred} p USING (actor)) x JOIN (SELECT t.actor, t.grp, p.community AS c FROM {truth} t LEFT JOIN {pred} p USING (actor)) y ON x.actor < y.actor)"""
