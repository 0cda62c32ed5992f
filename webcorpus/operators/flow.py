"""Workflows as named steps from table to table, any of which can be replaced, left out or added."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame

Stage = Callable[[DataFrame], DataFrame]


class Stages(dict[str, Stage]):
    """Steps by name, in order."""

    def replaced(self, **steps: Stage) -> Stages:
        """The same steps with others under the given names; a name that isn't there is an error."""
        unknown = set(steps) - set(self)
        if unknown:
            raise KeyError(f"no step {', '.join(sorted(unknown))}")
        return Stages(self | steps)

    def without(self, *names: str) -> Stages:
        return Stages({k: v for k, v in self.items() if k not in names})


def chain(rows: DataFrame, stages: Stages) -> DataFrame:
    for step in stages.values():
        rows = rows.transform(step)
    return rows
