"""A stateful processor for very many keys with small states: each key keeps its panes and answers for its window."""

from __future__ import annotations

from collections.abc import Iterator

from pyspark.sql import DataFrame, Row
from pyspark.sql.streaming import StatefulProcessor, StatefulProcessorHandle


class PaneProcessor(StatefulProcessor):
    """Panes of one split each: sum and count by pane; panes that the window has left are removed.

    Each micro-batch answers for the latest split that the key has seen.
    """

    def __init__(self, length: int):
        self.length = length

    def init(self, handle: StatefulProcessorHandle) -> None:
        self.panes = handle.getMapState("panes", "split long", "total long, n long")

    def handleInputRows(self, key, rows: Iterator[Row], timerValues) -> Iterator[Row]:  # noqa: N802, N803
        new: dict[int, list[int]] = {}
        for r in rows:
            pane = new.setdefault(r.split, [0, 0])
            pane[0] += r.cents
            pane[1] += 1
        for split, (total, n) in new.items():
            had = self.panes.getValue((split,)) if self.panes.containsKey((split,)) else (0, 0)
            self.panes.updateValue((split,), (had[0] + total, had[1] + n))
        top = max(k[0] for k in self.panes.keys())
        total = n = 0
        for k, v in list(self.panes.iterator()):
            if k[0] <= top - self.length:
                self.panes.removeKey((k[0],))
            else:
                total, n = total + v[0], n + v[1]
        yield Row(key=key[0], split=top, total=total, n=n)

    def close(self) -> None:
        pass


def paned(stream: DataFrame, key: str, length: int) -> DataFrame:
    return stream.groupBy(key).transformWithState(PaneProcessor(length), "key string, split long, total long, n long", "append", "none")
