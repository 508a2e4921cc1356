"""SQL for DuckDB that evaluates and fits over the joined table, as checks of the engine.
No query here is factorised."""

from __future__ import annotations

import re

from starfit.functions.losses import LOSSES
from starfit.sources.tables import ATTRIBUTES, ENTITIES, STARS, label_sql, names, weights


def duck(expr: str) -> str:
    """Array positions count from one there."""
    return re.sub(r"embedding\[(\d+)\]", lambda m: f"embedding[{int(m[1]) + 1}]", expr)


def joined(name: str, loss: str, how: str = "JOIN", where: str | None = None, pick: list[str] | None = None) -> str:
    """CTEs ending in t(y, features)."""
    kind, links = STARS[name]
    e = ENTITIES[kind]
    keep = pick or names(name)
    ctes = [f"s AS (SELECT {label_sql(e, loss)} AS y, " + ", ".join([f"{fk} AS fk_{a}" for a, fk in links] + [f"{x} AS {f}" for f, x in e.features.items()]) + f" FROM {e.table}" + (f" WHERE {where}" if where else "") + ")"]
    for a, _ in links:
        r = ATTRIBUTES[a]
        ctes.append(f"r_{a} AS (SELECT {r.key} AS key, " + ", ".join(f"{duck(x)} AS {f}" for f, x in r.features.items()) + f" FROM {r.table})")
    cols = ", ".join(f if f in e.features else f"coalesce({f}, 0e0) AS {f}" for f in keep)
    ctes.append(f"t AS (SELECT y, {cols} FROM s " + " ".join(f"{how} r_{a} ON s.fk_{a} = r_{a}.key" for a, _ in links) + ")")
    return "WITH " + ",\n".join(ctes)


def dot(features: list[str], w: list) -> str:
    return " + ".join(["0e0", *(f"({x!r}) * {f}" if isinstance(x, float) else f"{x} * {f}" for f, x in zip(features, w))])


def tall(agg: list[tuple[str, str, str]], source: str) -> str:
    return "\nUNION ALL ".join(f"SELECT '{c}' AS component, '{n}' AS name, round({v}, 6) + 0e0 AS value FROM {source}" for c, n, v in agg)


def evaluation(name: str, loss: str, how: str = "JOIN", where: str | None = None, pick: list[str] | None = None, w: list[float] | None = None) -> str:
    fs = pick or names(name)
    rule = LOSSES[loss]
    out = joined(name, loss, how, where, pick)
    out += f",\na AS (SELECT *, {dot(fs, w or weights(len(fs)))} AS a FROM t),\n"
    out += f"g AS (SELECT *, {rule.slope_sql('y', 'a')} AS g, {rule.value_sql('y', 'a')} AS f FROM a),\n"
    out += "z AS (SELECT CAST(count(*) AS DOUBLE) AS n, avg(f) AS loss, " + ", ".join(f"avg(g * {f}) AS {f}" for f in fs) + " FROM g)\n"
    return out + tall([("n", "n", "n"), ("loss", "loss", "loss"), *(("grad", f, f) for f in fs)], "z")


def descent(name: str, loss: str, steps: int, rate: float) -> str:
    """Batch gradient descent from zero with step rate / sqrt(k + 1), unrolled: the loss before each step and the last weights."""
    fs, rule = names(name), LOSSES[loss]
    out = joined(name, loss) + ",\nw0 AS (SELECT " + ", ".join(f"0e0 AS w_{f}" for f in fs) + ")"
    rows = []
    for k in range(steps):
        a = " + ".join(f"w_{f} * {f}" for f in fs)
        step = repr(rate / (k + 1) ** 0.5)
        out += f",\na{k} AS (SELECT t.*, {a} AS a FROM t, w{k}),\ng{k} AS (SELECT avg({rule.value_sql('y', 'a')}) AS loss, " + ", ".join(f"avg(({rule.slope_sql('y', 'a')}) * {f}) AS d_{f}" for f in fs) + f" FROM a{k})"
        out += f",\nw{k + 1} AS (SELECT " + ", ".join(f"w_{f} - {step} * d_{f} AS w_{f}" for f in fs) + f" FROM w{k}, g{k})"
        rows.append(f"SELECT {k} AS iter, 'loss' AS name, round(loss, 6) + 0e0 AS value FROM g{k}")
    rows += [f"SELECT {steps} AS iter, '{f}' AS name, round(w_{f}, 6) + 0e0 AS value FROM w{steps}" for f in fs]
    return out + "\n" + "\nUNION ALL ".join(rows)


def _sum(terms) -> str:
    return "(" + " + ".join(terms) + ")"


def search(name: str, loss: str, rounds: int, how: str = "gradient", batched: bool = True, c: float = 1e-4, trials: int = 12) -> str:
    """Descent from zero with steps halved from one until the loss falls enough, unrolled. how: 'gradient', or 'conjugate', which
    ends with one more evaluation. The first and last loss, and passes over the data."""
    fs, rule = names(name), LOSSES[loss]
    tries = [0.5**k for k in range(trials)]
    out = joined(name, loss).replace("t AS (SELECT y", "t AS MATERIALIZED (SELECT y") + ",\nw0 AS (SELECT " + ", ".join(f"0e0 AS w_{f}" for f in fs) + ")"
    last, extra = rounds - 1, []
    for k in range(rounds + (how == "conjugate")):
        a, b = (_sum(f"{p}_{f} * {f}" for f in fs) for p in "wd")
        out += f",\ne{k} AS MATERIALIZED (SELECT avg({rule.value_sql('y', 'a')}) AS loss, " + ", ".join(f"avg(({rule.slope_sql('y', 'a')}) * {f}) AS g_{f}" for f in fs) + f" FROM (SELECT t.*, {a} AS a FROM t, w{k}))"
        if k == rounds:
            last = k
            break
        if how == "gradient" or k == 0:
            out += f",\nd{k} AS MATERIALIZED (SELECT " + ", ".join(f"-g_{f} AS d_{f}" for f in fs) + f" FROM e{k})"
        else:
            beta = f"greatest(0e0, {_sum(f'n.g_{f} * (n.g_{f} - o.g_{f})' for f in fs)} / greatest({_sum(f'o.g_{f} * o.g_{f}' for f in fs)}, 1e-300))"
            out += f",\nb{k} AS MATERIALIZED (SELECT {beta} AS beta FROM e{k} n, e{k - 1} o)"
            out += f",\nu{k} AS MATERIALIZED (SELECT {_sum(f'g_{f} * (-g_{f} + beta * d_{f})' for f in fs)} < 0 AS falls FROM e{k}, b{k}, d{k - 1})"
            out += f",\nd{k} AS MATERIALIZED (SELECT " + ", ".join(f"-g_{f} + CASE WHEN falls THEN beta * d_{f} ELSE 0e0 END AS d_{f}" for f in fs) + f" FROM e{k}, b{k}, u{k}, d{k - 1})"
        out += f",\nl{k} AS MATERIALIZED (SELECT " + ", ".join(f"avg({rule.value_sql('y', f'a + {t!r} * b')}) AS v{i}" for i, t in enumerate(tries)) + f" FROM (SELECT y, {a} AS a, {b} AS b FROM t, w{k}, d{k}))"
        slope = _sum(f"g_{f} * d_{f}" for f in fs)
        out += f",\nz{k} AS MATERIALIZED (SELECT CASE " + " ".join(f"WHEN v{i} <= loss + {c * t!r} * slope THEN {i}" for i, t in enumerate(tries)) + f" END AS i FROM l{k}, (SELECT loss, {slope} AS slope FROM e{k}, d{k}))"
        out += f",\nw{k + 1} AS MATERIALIZED (SELECT " + ", ".join(f"w_{f} + coalesce(power(5e-1, i), 0e0) * d_{f} AS w_{f}" for f in fs) + f" FROM w{k}, d{k}, z{k})"
        extra.append("1e0" if batched else f"(SELECT i + 1e0 FROM z{k})")
    passes = " + ".join([f"{last + 1}e0", *extra])
    return out + f"\nSELECT 'first' AS name, round(loss, 4) AS value FROM e0\nUNION ALL SELECT 'last', round(loss, 4) FROM e{last}\nUNION ALL SELECT 'passes', {passes}"


def proximal(name: str, loss: str, rounds: int, rate: float, l1: float) -> str:
    """Gradient steps of rate / sqrt(k + 1), each followed by the shrinkage of all weights but the constant's, unrolled."""
    fs, rule = names(name), LOSSES[loss]
    out = joined(name, loss).replace("t AS (SELECT y", "t AS MATERIALIZED (SELECT y") + ",\nw0 AS (SELECT " + ", ".join(f"0e0 AS w_{f}" for f in fs) + ")"
    for k in range(rounds):
        step = rate / (k + 1) ** 0.5
        out += f",\ne{k} AS MATERIALIZED (SELECT avg({rule.value_sql('y', 'a')}) AS loss, " + ", ".join(f"avg(({rule.slope_sql('y', 'a')}) * {f}) AS g_{f}" for f in fs) + f" FROM (SELECT t.*, {_sum(f'w_{f} * {f}' for f in fs)} AS a FROM t, w{k}))"
        moved = {f: f"(w_{f} - {step!r} * g_{f})" for f in fs}
        cut = {f: 0.0 if f == "one" else step * l1 for f in fs}
        out += f",\nw{k + 1} AS MATERIALIZED (SELECT " + ", ".join(f"sign({moved[f]}) * greatest(abs({moved[f]}) - {cut[f]!r}, 0e0) AS w_{f}" for f in fs) + f" FROM w{k}, e{k})"
    full = lambda k: f"round(loss + {l1!r} * {_sum(f'abs(w_{f})' for f in fs if f != 'one')}, 4)"
    return out + f"\nSELECT 'first' AS name, {full(0)} AS value FROM e0, w0\nUNION ALL SELECT 'last', {full(rounds - 1)} FROM e{rounds - 1}, w{rounds - 1}\nUNION ALL SELECT 'passes', {rounds}e0"
