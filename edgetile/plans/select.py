"""Grid selection: which files a query reads, from the manifest alone."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F


def spans(manifest: dict, nodes: list[int]) -> tuple[list[int], list[int], list[int], list[int]]:
    """(blocks as source, blocks as destination, grid rows, grid columns) of the nodes."""
    p = sorted({v // manifest["width"] for v in nodes})
    q = sorted({v // manifest["width_dst"] for v in nodes})
    return p, q, sorted({x // manifest["rows_per_grid"] for x in p}), sorted({x // manifest["cols_per_grid"] for x in q})


def grids(manifest: dict, kind: str, nodes: list[int] | None = None, at: dict | None = None) -> list[tuple[int, int]]:
    """Grid coordinates, empty grids included. kind: global, in, out, both, induced (rows x columns of all nodes), literal (as both)."""
    rows, cols = range(manifest["grid_rows"]), range(manifest["grid_cols"])
    if kind == "global" or nodes is None and at is None:
        return [(r, c) for r in rows for c in cols]
    _, _, gr, gc = spans(manifest, nodes) if at is None else (None, None, at["gr"], at["gc"])
    keep = {
        "in": lambda r, c: c in gc,
        "out": lambda r, c: r in gr,
        "both": lambda r, c: r in gr or c in gc,
        "literal": lambda r, c: r in gr or c in gc,
        "induced": lambda r, c: r in gr and c in gc,
    }[kind]
    return [(r, c) for r in rows for c in cols if keep(r, c)]


BLOCK_LIST = 1_000  # blocks that a predicate names one by one; above it rows are pruned by grid alone


def places(manifest: dict, nodes: DataFrame) -> dict:
    """Grid rows and columns of a table of nodes (nid), and their blocks if they are few: what a selection needs of a node set of any size. The lists
    are bounded by the side of the grid, not by the nodes."""
    at = nodes.select(F.floor(F.col("nid") / manifest["width"]).alias("p"), F.floor(F.col("nid") / manifest["width_dst"]).alias("q"))
    at = at.select("p", "q", F.floor(F.col("p") / manifest["rows_per_grid"]).alias("gr"), F.floor(F.col("q") / manifest["cols_per_grid"]).alias("gc"))
    few = lambda c: F.when(F.approx_count_distinct(c) <= BLOCK_LIST, F.lit(True)).alias(f"few_{c}")
    got = at.agg(F.collect_set("gr").alias("gr"), F.collect_set("gc").alias("gc"), few("p"), few("q")).first()
    out = {"gr": sorted(got["gr"]), "gc": sorted(got["gc"]), "p": None, "q": None}
    named = [c for c in ("p", "q") if got[f"few_{c}"]]
    if named:
        out |= {c: sorted(x) for c, x in zip(named, at.agg(*[F.collect_set(c) for c in named]).first())}
    return out


def predicate(manifest: dict, kind: str, nodes: list[int] | None = None, at: dict | None = None) -> tuple[Column, Column | None]:
    """(partition predicate, block predicate): the first prunes folders, the second reaches the Parquet row groups."""
    if at is None:
        p, q, gr, gc = spans(manifest, nodes)
    else:
        p, q, gr, gc = at["p"], at["q"], at["gr"], at["gc"]
    none = F.lit(False)
    row, col = F.col("gr").isin(gr) if gr else none, F.col("gc").isin(gc) if gc else none
    brow, bcol = (None if x is None else F.col(c).isin(x) if x else none for c, x in (("p", p), ("q", q)))
    grid = {"in": col, "out": row, "both": row | col, "literal": row | col, "induced": row & col}[kind]
    wanted = {"in": [bcol], "out": [brow], "both": [brow, bcol], "literal": [brow, bcol], "induced": [brow, bcol]}[kind]
    if any(x is None for x in wanted):
        return grid, None
    return grid, wanted[0] if len(wanted) == 1 else brow & bcol if kind == "induced" else brow | bcol
