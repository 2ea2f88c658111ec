"""Automata over arrays of labels as column expressions, and the same as UDFs for comparison."""

from __future__ import annotations

import pandas as pd
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T

from pathunion.automata.fa import Fa, minimal_dfa
from pathunion.lang.parser import parse_path


def accepts(dfa: Fa, labels: Column) -> Column:
    """Whether the automaton accepts an array of labels: a fold over a literal move table, no Python."""
    entries = [x for a, label, b in dfa.moves for x in (F.lit(f"{a} {label}"), F.lit(b))]
    table = F.create_map(*entries) if entries else F.create_map(F.lit(""), F.lit(-1))
    step = lambda q, x: F.coalesce(F.element_at(table, F.concat_ws(" ", q.cast("string"), x)), F.lit(-1))
    end = F.aggregate(labels, F.lit(dfa.start), step)
    return F.coalesce(end.isin([F.lit(q) for q in sorted(dfa.accept)]), F.lit(False)) if dfa.accept else F.lit(False)


def accepts_udf(dfa: Fa):
    @F.pandas_udf(T.BooleanType())
    def run(words: pd.Series) -> pd.Series:
        return words.map(lambda w: w is not None and dfa.accepts(list(w)))

    return run


def reduce_dfa(dfa: Fa):
    """Final state of a group's word, given as (order, label) columns; -1 where the word leaves the automaton.

    A partial word is the vector of states it leads to from each state, and those compose, so the fold is associative.
    """
    table = {(a, x): b for a, x, b in dfa.moves}

    @F.pandas_udf("int")
    def run(order: pd.Series, label: pd.Series) -> int:
        q = dfa.start
        for x in label.iloc[order.argsort(kind="stable")]:
            q = table.get((q, x), -1)
        return int(q)

    return run


def path_edges_udtf():
    """A table function from a path expression to the moves of its minimal automaton, for SQL too."""

    @F.udtf(returnType="state_from int, label string, state_to int, is_start boolean, is_accept boolean")
    class PathEdges:
        def eval(self, text: str):
            yield from minimal_dfa(parse_path(text)).rows()

    return PathEdges


def local_frontier(df: DataFrame, group: str, src: str, label: str, dst: str, dfa: Fa) -> DataFrame:
    """The whole search inside groups that no path leaves (a conversation, a user): pairs (group, src, dst).

    A group must fit a task; for unbounded groups use run_frontiers.
    """

    def run(pdf: pd.DataFrame) -> pd.DataFrame:
        out: dict[int, list[tuple[str, int]]] = {}
        for a, x, b in zip(pdf[src], pdf[label], pdf[dst], strict=True):
            out.setdefault(a, []).append((x, b))
        move = {(a, x): b for a, x, b in dfa.moves}
        pairs = []
        for s in sorted(out):
            seen, todo = {(s, dfa.start)}, [(s, dfa.start)]
            while todo:
                n, q = todo.pop()
                for x, b in out.get(n, ()):
                    t = (b, move.get((q, x)))
                    if t[1] is not None and t not in seen:
                        seen.add(t)
                        todo.append(t)
            pairs += sorted({(s, n) for n, q in seen if q in dfa.accept and (n, q) != (s, dfa.start)})
        return pd.DataFrame({group: pdf[group].iloc[:1].repeat(len(pairs)).to_numpy(), "src": [p[0] for p in pairs], "dst": [p[1] for p in pairs]}).astype({"src": "int64", "dst": "int64"})

    kind = dict(df.dtypes)[group]
    return df.groupBy(group).applyInPandas(run, f"{group} {kind}, src long, dst long")
