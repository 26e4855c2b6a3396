"""Windows around hits of repeated pieces, against a plain edit distance."""

import random

from motif_blocks.llm.op4_decontamination import BUDGET, Matcher

from .test_operators import edit_distance


def distances(item, text):
    return [d for _, d, *_ in Matcher([(1, " ".join(item))]).matches(" ".join(text))]


def test_a_window_starts_where_its_earliest_hit_may():
    item = "p q r a b c d a b c d s t u v".split()
    text = "y0 y1 y2 y3 y4 p X r a Y c d a b c d s t Z v y5 y6 y7 y8 y9".split()
    assert edit_distance(item, text) == 3 and distances(item, text) == [3]


def test_items_with_repeated_pieces():
    r = random.Random(5)
    for _ in range(4000):
        item = [r.choice("abcd") for _ in range(r.randint(5, 25))]
        part = list(item)
        for _ in range(r.randint(0, 6)):
            k = r.randrange(len(part))
            part[k : k + 1] = r.choice([[], [r.choice("abcdx")], [part[k], r.choice("abcdx")]])
            part = part or ["a"]
        text = ["y"] * r.randint(0, 20) + part + [r.choice("abyyy") for _ in range(r.randint(0, 20))]
        want = edit_distance(item, text)
        assert distances(item, text) == [want] * (want <= int(BUDGET * len(item)))
