"""Rules as text: one linear recursive rule and one exit rule are brought to the three-relation form.

``r(X,Y) :- a(X,Z), b(Z,W), r(W,V), c(V,Y).`` has a chain before the recursive atom and one after it; chains are joined to one
relation each, an empty chain is the identity over the exit relation's nodes. A query binds the first argument, the second
(relations change places and direction), both, or none.
"""

from __future__ import annotations

import re
from dataclasses import dataclass

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from steadyhop.operators.baselines import delta_pairs
from steadyhop.operators.sets import NODE, Metrics, Triple
from steadyhop.plans.choose import solve

ATOM = re.compile(r"(\w+)\s*\(\s*(\?|'[^']*'|\w+)\s*,\s*(\?|'[^']*'|\w+)\s*\)")


@dataclass(frozen=True)
class Atom:
    name: str
    first: str
    second: str


@dataclass(frozen=True)
class RuleProgram:
    """Chains of relation names; a leading ``-`` marks one that is read backwards."""

    name: str
    before: tuple[str, ...]
    exit_: tuple[str, ...]
    after: tuple[str, ...]


class NotLinear(ValueError):
    """The rules are not one linear recursive rule and one exit rule over chains."""


def _atoms(text: str) -> list[Atom]:
    return [Atom(*m.groups()) for m in ATOM.finditer(text)]


def _chain(atoms: list[Atom], start: str, end: str) -> tuple[str, ...]:
    """The order in which atoms lead from one variable to another."""
    out, at, left = [], start, list(atoms)
    while left:
        step = next((a for a in left if at in (a.first, a.second)), None)
        if step is None:
            raise NotLinear(f"no atom goes on from {at}")
        left.remove(step)
        out.append(step.name if step.first == at else "-" + step.name)
        at = step.second if step.first == at else step.first
    if at != end:
        raise NotLinear(f"the chain from {start} ends at {at}, not {end}")
    return tuple(out)


def parse_rules(text: str) -> tuple[RuleProgram, Atom | None]:
    """The program and the query, if there is one (an atom with ``?``)."""
    rules, query = [], None
    for part in filter(str.strip, re.split(r"(?<=[.?])\s*\n|\n|(?<=\))\s*[.?](?=\s|$)", text)):
        if ":-" in part:
            head, _, body = part.partition(":-")
            rules.append((_atoms(head)[0], _atoms(body)))
        elif found := _atoms(part):
            query = found[0]
    recursive = [(h, b) for h, b in rules if any(a.name == h.name for a in b)]
    exits = [(h, b) for h, b in rules if all(a.name != h.name for a in b)]
    if len(recursive) != 1 or len(exits) != 1 or recursive[0][0].name != exits[0][0].name:
        raise NotLinear("one recursive rule and one exit rule of one relation are wanted")
    head, body = recursive[0]
    own = [a for a in body if a.name == head.name]
    if len(own) != 1:
        raise NotLinear("the recursive relation may come once in the body")
    inner, rest = own[0], [a for a in body if a.name != head.name]
    before = _reachable(rest, head.first, {inner.first})
    after = [a for a in rest if a not in before]
    ehead, ebody = exits[0]
    return RuleProgram(head.name, _chain(before, head.first, inner.first), _chain(ebody, ehead.first, ehead.second), _chain(after, inner.second, head.second)), query


def _reachable(atoms: list[Atom], start: str, stop: set[str]) -> list[Atom]:
    out, front = [], {start}
    if start in stop:
        return out
    while True:
        new = [a for a in atoms if a not in out and {a.first, a.second} & (front - stop)]
        if not new:
            return out
        out += new
        front |= {v for a in new for v in (a.first, a.second)}


def _relation(chain: tuple[str, ...], tables: dict[str, DataFrame], identity: DataFrame) -> DataFrame:
    """A chain joined to one relation (src, dst)."""
    out = None
    for name in chain:
        t = tables[name.lstrip("-")].select("src", "dst")
        t = t.select(F.col("dst").alias("src"), F.col("src").alias("dst")) if name.startswith("-") else t
        step = t.select(F.col("src").alias("mid"), F.col("dst").alias("to"))
        out = t if out is None else out.join(step, F.col("dst") == F.col("mid")).select("src", F.col("to").alias("dst"))
    return (identity if out is None else out).distinct()


def plan_parts(program: RuleProgram, tables: dict[str, DataFrame], binding: str = "first") -> Triple:
    """The three relations for a query that binds the ``first`` or the ``second`` argument."""
    exit_ = _relation(program.exit_, tables, None)
    nodes = exit_.select(F.explode(F.array("src", "dst")).alias("src"))
    for name in (*program.before, *program.after):
        nodes = nodes.union(tables[name.lstrip("-")].select(F.explode(F.array("src", "dst")).alias("src")))
    identity = nodes.distinct().select("src", F.col("src").alias("dst"))
    before, after = _relation(program.before, tables, identity), _relation(program.after, tables, identity)
    if binding == "first":
        return Triple(before, exit_, after).clean()
    turned = lambda e: e.select(F.col("dst").alias("src"), F.col("src").alias("dst"))
    return Triple(turned(after), turned(exit_), turned(before)).clean()


def linear_recursive(text: str, tables: dict[str, DataFrame], **options) -> DataFrame:
    """Answers of the query in the text: (node) for one bound argument, (x, y) for none or both."""
    program, query = parse_rules(text)
    if query is None:
        raise NotLinear("the text has no query")
    value = lambda t, kind: int(t) if kind in ("bigint", "int") else t.strip("'")
    kind = dict(next(iter(tables.values())).dtypes)["src"]
    if query.first != "?" and query.second != "?":
        g = plan_parts(program, tables)
        found = solve(g, value(query.first, kind), **options).answers.where(F.col(NODE) == F.lit(value(query.second, kind)))
        return found.select(F.lit(value(query.first, kind)).alias("x"), F.col(NODE).alias("y"))
    if query.first != "?":
        return solve(plan_parts(program, tables), value(query.first, kind), **options).answers
    if query.second != "?":
        return solve(plan_parts(program, tables, "second"), value(query.second, kind), **options).answers
    g = plan_parts(program, tables)
    return delta_pairs(g.ep.select(F.col("src").alias("x"), F.col("dst").alias("y")), g.dp, g.ip, Metrics("all"))
