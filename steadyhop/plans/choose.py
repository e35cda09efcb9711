"""Choice of the tier: packed where the relations are small, level by level where they are not, residues where levels do not repeat in time."""

from __future__ import annotations

from pyspark.sql import functions as F

from steadyhop.operators.aligned import solve_aligned
from steadyhop.operators.packed import PACKED_EDGES, ROUNDS, pack, solve_packed
from steadyhop.operators.residue import solve_residue
from steadyhop.operators.sets import NODE, BudgetExceeded, Result, Triple, edge_tables


def solve(g: Triple, source, packed_edges: int = PACKED_EDGES, rounds: int = 200, residue_rounds: int | None = 2000) -> Result:
    """Answers of one constant by the tier that suits; ``metrics.values['tier']`` is 0 packed, 1 levels, 2 residues.

    Distributed rounds are the cost that counts, so levels get a budget; after it the residue method takes over, whose rounds are
    bounded by the longest way past the cycles and by what states bring new ones, not by a repeat. Its own budget ends in ``BudgetExceeded``.
    """
    plain = g.walks()
    edges = sum(t.count() for e in (plain.dp, plain.ep, plain.ip) for t in edge_tables(e).values())
    if edges <= packed_edges:
        one = plain.dp.sparkSession.range(1).select(F.col("id").alias("qid"), F.lit(source).cast(plain.dp.schema["src"].dataType).alias(NODE))
        found = solve_packed(plain, one, "auto", ROUNDS, packed_edges, packed=pack(plain, packed_edges, edges))
        found.answers = found.answers.select(NODE)
        tier = 0
    else:
        try:
            found, tier = solve_aligned(g, source, max_levels=rounds), 1
        except BudgetExceeded:
            found, tier = solve_residue(plain, source, max_rounds=residue_rounds), 2
    found.metrics.put("tier", tier)
    found.metrics.put("edges", edges)
    return found
