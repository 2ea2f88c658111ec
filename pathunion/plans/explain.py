"""Plans as readable lines."""

from __future__ import annotations

from .ir import FrontierPlan


def explain_rows(p: FrontierPlan) -> list[tuple[int, str]]:
    seed = p.seed.kind + (f" {p.seed.value}" if p.seed.value is not None else "")
    lines = [f"{p.name}: {p.note}", f"seed {seed}"]
    lines += [f"{m.from_q} -> {m.to_q} {m.kind} {m.symbol}" for m in p.moves]
    lines.append(f"accept {sorted(p.accept)}" + (f", start = {p.start_is}" if p.start_is is not None else "") + (f", end = {p.end_is}" if p.end_is is not None else ""))
    if p.estimate:
        lines.append(f"estimated walks {p.estimate.walks:.1f}, pairs {p.estimate.pairs:.1f}")
    for c in p.children:
        lines += ["  " + t for _, t in explain_rows(c)]
    return list(enumerate(lines))


def explain(p: FrontierPlan) -> str:
    return "\n".join(t for _, t in explain_rows(p))
