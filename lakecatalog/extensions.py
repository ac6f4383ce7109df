"""What a team can add without touching the engine: crawlers, analyzers, removal predicates, sections and signals."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import Column, DataFrame

KINDS = ("crawler", "analyzer", "predicate", "section", "signal")


class Extensions:
    """Named pure functions by kind: crawlers and analyzers give frames, predicates and signals give columns, sections
    give postings. Using one is a plain call, so Catalyst sees through all of them."""

    def __init__(self):
        self._found: dict[str, dict[str, Callable]] = {k: {} for k in KINDS}

    def register(self, kind: str, name: str) -> Callable[[Callable], Callable]:
        if kind not in self._found:
            raise KeyError(f"no such kind of extension: {kind}")

        def add(f: Callable) -> Callable:
            if name in self._found[kind]:
                raise ValueError(f"{kind} {name} is registered twice")
            self._found[kind][name] = f
            return f

        return add

    def names(self, kind: str) -> list[str]:
        return sorted(self._found[kind])

    def analyse(self, cat: DataFrame, *names: str) -> DataFrame:
        for n in names or self.names("analyzer"):
            cat = self._found["analyzer"][n](cat)
        return cat

    def removable(self, *names: str) -> Column:
        """True where any of the named predicates asks for removal."""
        out = None
        for n in names or self.names("predicate"):
            one = self._found["predicate"][n]()
            out = one if out is None else out | one
        return out

    def signals(self, weights: dict[str, float]) -> dict[str, tuple[Column, float]]:
        """For `importance.static_importance`."""
        return {n: (self._found["signal"][n](), w) for n, w in weights.items()}

    def sections(self, cat: DataFrame) -> list[DataFrame]:
        return [self._found["section"][n](cat) for n in self.names("section")]

    def crawl(self, *args) -> list[DataFrame]:
        return [self._found["crawler"][n](*args) for n in self.names("crawler")]
