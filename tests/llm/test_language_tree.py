"""The walk over pieces by character sums what the plain forward algorithm sums."""

import math
import random

from treewindow.llm.language_id import Segmenter


def test_walk_of_the_tree_equals_the_plain_sum():
    rng = random.Random(3)
    pieces = {"".join(rng.choice("abé▁") for _ in range(rng.randint(1, 5))) for _ in range(60)} - {"b"}
    seg = Segmenter({p: tuple(rng.random() / 50 for _ in range(4)) for p in sorted(pieces)}, list("wxyz"))
    assert set(seg.tree) == {p[0] for p in pieces}
    for _ in range(300):
        word = "".join(rng.choice("abéq") for _ in range(rng.randint(1, 20)))
        assert all(math.isclose(got, seg._forward(word, k), rel_tol=1e-9) for k, got in enumerate(seg._forward4(word)))
