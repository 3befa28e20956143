"""SQL for DuckDB that gives what the engine gives, from self joins of the edge list alone."""

from __future__ import annotations

from cutloom.plans.pattern import Pattern, pattern
from cutloom.plans.symmetry import automorphisms, order_constraints
from cutloom.sources.graphs import SQL

#: Partition of a vertex, by graph, for k parts.
PARTS = {"event": "({v}) * {k} // (SELECT count(*) FROM events)"}
MODULO = "({v}) % {k}"


def part(graph: str, v: str, k: int = 4) -> str:
    return PARTS.get(graph.rstrip("24"), MODULO).format(v=v, k=k)


def edge_cte(graph: str) -> str:
    return f"e AS ({SQL[graph]}), adj AS (SELECT src u, dst v FROM e UNION ALL SELECT dst, src FROM e)"


def instances_sql(p: Pattern, graph: str, mode: str = "subgraphs", k: int = 4) -> str:
    """WITH clause that ends in the table inst(u0.., phase)."""
    home: dict[int, str] = {}
    joins, conditions = [], []
    left = list(p.edges)
    while left:
        a, b = next(x for x in left if not home or x[0] in home or x[1] in home)
        left.remove((a, b))
        name = f"j{a}{b}"
        on = []
        for v, col in ((a, "u"), (b, "v")):
            if v in home:
                on.append(f"{home[v]} = {name}.{col}")
            else:
                home[v] = f"{name}.{col}"
        joins.append(f"adj {name}" + (f" ON {' AND '.join(on)}" if joins else ""))
    conditions += [f"{home[a]} <> {home[b]}" for a in range(p.n) for b in range(a + 1, p.n) if not p.adjacent(a, b)]
    if mode == "subgraphs":
        conditions += [f"{home[a]} < {home[b]}" for a, b in order_constraints(automorphisms(p))]
    cols = ", ".join(f"{home[v]} AS u{v}" for v in range(p.n))
    where = f" WHERE {' AND '.join(conditions)}" if conditions else ""
    crossing = " OR ".join(f"{part(graph, 'u0', k)} <> {part(graph, f'u{v}', k)}" for v in range(1, p.n))
    return f"WITH {edge_cte(graph)}, raw AS (SELECT {cols} FROM {' JOIN '.join(joins)}{where}), inst AS (SELECT *, CASE WHEN {crossing} THEN 'inter' ELSE 'intra' END AS phase FROM raw) "


def count_sql(name: str, graph: str, mode: str = "subgraphs", phase: str | None = None) -> str:
    tail = f" WHERE phase = '{phase}'" if phase else ""
    return instances_sql(pattern(name), graph, mode) + f"SELECT count(*) AS instances FROM inst{tail}"


def list_sql(name: str, graph: str, mode: str = "subgraphs", phase: str | None = None) -> str:
    p = pattern(name)
    tail = f" WHERE phase = '{phase}'" if phase else ""
    return instances_sql(p, graph, mode) + f"SELECT {', '.join(f'u{v}' for v in range(p.n))}, phase FROM inst{tail}"


def phase_sql(name: str, graph: str, mode: str = "subgraphs") -> str:
    return instances_sql(pattern(name), graph, mode) + "SELECT p.phase, count(inst.u0) AS instances FROM (VALUES ('intra'), ('inter')) p(phase) LEFT JOIN inst ON inst.phase = p.phase GROUP BY p.phase"


def representative_rows_sql(name: str, graph: str, k: int = 4) -> str:
    """Crossing mappings by the pattern edge on which their least cut edge lies, one pattern edge for each orbit."""
    from cutloom.plans.symmetry import edge_orbits

    p = pattern(name)
    cuts = ", ".join(f"CASE WHEN {part(graph, f'u{a}', k)} <> {part(graph, f'u{b}', k)} THEN {{lo: least(u{a}, u{b}), hi: greatest(u{a}, u{b}), e: '{a}-{b}'}} END" for a, b in p.edges)
    least = f"list_min([{cuts}]).e"
    firsts = ", ".join(f"('{o[0][0]}-{o[0][1]}', {len(o)})" for o in edge_orbits(p))
    return instances_sql(p, graph, "mappings") + f"SELECT o.anchor, o.orders, count(m.e) AS rows FROM (VALUES {firsts}) o(anchor, orders) LEFT JOIN (SELECT {least} AS e FROM inst WHERE phase = 'inter') m ON m.e = o.anchor GROUP BY o.anchor, o.orders"
