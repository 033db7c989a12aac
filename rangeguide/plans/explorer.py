"""The fluent form: choose a summary, filter, guide, respond.  Nothing runs before an action."""

from __future__ import annotations

from collections.abc import Sequence

from pyspark.sql import DataFrame

from ..operators import answer, contour, feedback, grid, stops
from ..operators.domain import Bounds, bounds

CELL_LIMIT = 200_000


class Explorer:
    """One exploration of a table over some dimensions."""

    def __init__(self, df: DataFrame, dims: Sequence[str], domain: Bounds | None = None):
        self.df, self.dims = df, tuple(dims)
        self.domain = domain or bounds(df, dims)
        self.box: dict[str, tuple[float, float]] = {}
        self.moved: str | None = None
        self.method, self.n = "exact", 20
        self.cells: DataFrame | None = None
        self.contour: contour.Contour | None = None
        self._frozen: DataFrame | None = None
        self._rule: str | None = None
        self._calls: dict = {}

    def reduce(self, method: str = "auto", n: int = 20, k: int | str = "gap", cell_limit: int = CELL_LIMIT, seeds=None) -> Explorer:
        """grid, contour, exact, or auto: a grid unless a sketch says it would have too many cells or not reduce.

        k: clusters of a contour, by the gap statistic if not given.
        """
        if method == "auto":
            expected = grid.expected_cells(self.df, self.dims, self.domain, n)
            method = "grid" if expected <= cell_limit else "contour"
        self.method, self.n = method, n
        if method == "grid":
            self.cells = grid.build(self.df, self.dims, self.domain, n).persist()
        elif method == "contour":
            self.contour = contour.fit(self.df, self.dims, self.domain, n, k, seeds)
        return self

    def where(self, box: dict[str, tuple[float, float]], moved: str | None = None) -> Explorer:
        self.box = {**self.box, **box}
        self.moved = moved or (next(iter(box)) if len(box) == 1 else None)
        return self

    def reset(self) -> Explorer:
        self.box, self.moved = {}, None
        return self

    def histograms(self, own: bool = False) -> DataFrame:
        if self.method == "contour":
            return answer.contour_histograms(self.contour.hists, self.box, self.domain, self.n, own=own)
        cells = self.cells if self.cells is not None else grid.build(self.df, self.dims, self.domain, self.n)
        return answer.grid_histograms(cells, self.box, self.domain, self.n, own=own)

    def count(self) -> DataFrame:
        if self.method == "grid":
            return answer.grid_count(self.cells, self.box, self.domain, self.n)
        if self.method == "contour":
            return answer.contour_count(self.contour.hists, self.box, self.domain, self.n)
        return answer.exact_count(self.df, self.box)

    def stops(self) -> DataFrame:
        """(dim, pos, delta): of the grid they follow the filters, of the contour they do not."""
        if self._frozen is not None:
            return self._frozen
        if self.method == "contour":
            hists = self.contour.hists
            outer = contour.edges(hists, self.domain, self.n, edge="outer")
            found = stops.contour_stops(contour.edges(hists, self.domain, self.n), contour.density(hists, outer)).withColumnRenamed("density", "delta")
        else:
            hist = answer.dense(self.histograms(), grid.edges(self.df.sparkSession, self.domain, self.n))
            found = stops.delta(hist, "bins", "total", "abs")
            if self.moved:
                found = found.where(f"dim <> '{self.moved}'")
        if self._rule:
            found = stops.by_rule(found, self._rule)
        return feedback.apply(found, self._calls) if self._calls else found

    def freeze_stops(self) -> Explorer:
        """Stops stay as they are while the user goes on filtering."""
        self._frozen = self.stops().persist()
        return self

    def guide(self, rule: str) -> Explorer:
        self._rule = rule
        return self

    def respond(self, name: str, *args: float) -> Explorer:
        self._calls[name] = (name, args)
        return self
