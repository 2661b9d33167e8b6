"""An item-at-a-time interpreter of a two-way join with stacks, to pin the counters of the synthetic experiment.

Each side is a stack of items. A left item meets the items of the right stack in turn; a sketch that met
another one has the right block cleaned, whose objects take its place; then the left one is cleaned and
its objects meet what is left. Nothing co-refers and each object joins the same id of the other side.
"""

import pytest

from dirtyspj import workloads
from dirtyspj.plans.strategies import run


def pull(r: int, size: int) -> dict[str, int]:
    counts = {"resolves": 0, "BB": 0, "answers": 0}
    blocks = [range(k, k + size) for k in range(0, r, size)]

    def clean(block):
        counts["resolves"] += len(block) * (len(block) - 1) // 2
        return [("O", range(i, i + 1)) for i in block]

    left, right = [("B", b) for b in reversed(blocks)], [("B", b) for b in blocks]
    while left:
        kind, one = left.pop()
        met, k = False, 0
        while k < len(right):
            other_kind, other = right[k]
            counts["BB"] += kind == other_kind == "B"
            touches = one[0] <= other[-1] and other[0] <= one[-1]
            if touches and kind == other_kind == "O":
                counts["answers"] += 1
            elif touches:
                met = met or kind == "B"
                if other_kind == "B":
                    right[k : k + 1] = clean(other)
                    continue
            k += 1
        if met:
            left += reversed(clean(one))
    return counts


@pytest.mark.parametrize("level,resolves,tests", [(0, 999_000, 1), (1, 99_000, 55), (2, 9_000, 5_050), (3, 0, 500_500)])
def test_counters_by_level(level, resolves, tests):
    got = pull(1000, 1000 // 10**level)
    assert got == {"resolves": resolves, "BB": tests, "answers": 1000}


def test_rounds_clean_what_the_interpreter_cleans(spark, sf_dir):
    got = run(workloads.synth_query(spark, sf_dir, 1000, 2), "lazy", measure=True)
    assert sum(got.resolves.values()) == pull(1000, 10)["resolves"] and got.answer.count() == 1000
