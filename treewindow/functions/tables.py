"""Table functions: a row to many, for lifts that SQL has no word for."""

from __future__ import annotations

from collections.abc import Iterator

from pyspark.sql.functions import udtf


@udtf(returnType="place int, token string")
class Tokens:
    """Words of a text by white space, with their places; a null text has none."""

    def eval(self, text: str) -> Iterator[tuple[int, str]]:
        for i, token in enumerate((text or "").split()):
            yield i, token


@udtf(returnType="slide_id int")
class SlidesOf:
    """The slides whose window [slide, slide + length) holds a split, of those from 0 to last."""

    def eval(self, split: int, length: int, last: int) -> Iterator[tuple[int]]:
        for s in range(max(0, split - length + 1), min(split, last) + 1):
            yield (s,)
