"""Decontamination by its own rule: enough words of which enough agree, wherever the others stand."""

import itertools
import random
from fractions import Fraction

import numpy as np
import pyarrow as pa

from cadence.llm import decontaminate

WORDS = [f"w{k}" for k in range(59)]


def leaks(agree: str, item=None) -> list[tuple]:
    """Overlaps of an item with a text that holds it, changed where agree has a 0."""
    item = item or WORDS[: len(agree)]
    text = " ".join(["before it"] + [w if a == "1" else f"other{k}" for k, (w, a) in enumerate(zip(item, agree, strict=True))] + ["after it"])
    index = decontaminate.Index([(0, " ".join(item))])
    batch = pa.RecordBatch.from_pydict({"text": [text]})
    return list(decontaminate.overlaps(batch, "text", index, decontaminate.MIN_WORDS, decontaminate.MIN_AGREE))


def best(agree, need, share):
    """By every stretch."""
    found = []
    for x, y in itertools.combinations(range(len(agree) + 1), 2):
        same = sum(agree[x:y])
        if y - x >= need and same >= share * (y - x):
            found.append((same * share.denominator - share.numerator * (y - x), y - x, x, same))
    return max(found, default=None)


def test_best_stretch_is_that_of_all_stretches():
    rnd = random.Random(29)
    for _ in range(400):
        p, need, share = rnd.choice((0.5, 0.7, 0.8, 0.9)), rnd.randint(1, 14), Fraction(rnd.choice(("0.8", "0.75", "1", "0.5")))
        agree = [rnd.random() < p for _ in range(rnd.randint(1, 40))]
        got, want = decontaminate.stretch(np.array(agree), need, share), best(agree, need, share)
        assert got == (want and (want[0], want[3], want[2], want[1]))


def test_a_copied_part_is_found_among_reworded_words():
    around = "1110110" * 3
    for agree in (around + "1" * 13 + around[::-1], "1" * 13 + "1101110" * 6, ("1101110" * 6)[::-1] + "1" * 13):
        assert agree.count("1") < 0.8 * len(agree)
        ((row, item, start, n, same),) = leaks(agree)
        assert n >= 13 and same >= 0.8 * n and agree[start - 2 : start - 2 + n].count("1") == same
    assert not leaks("1" * 9 + "0" * 50)


def fits(mask: str, agree: str) -> bool:
    return any(all(a == "1" for m, a in zip(mask, agree[k:], strict=False) if m == "1") for k in range(len(agree) - len(mask) + 1))


def changed(n: int, d: int):
    for gone in itertools.combinations(range(n), d):
        yield "".join("0" if k in gone else "1" for k in range(n))


def test_some_mask_fits_every_stretch_that_meets_the_rule():
    masks = decontaminate.seeds(13, 0.8)
    for n in range(13, 25):  # 25 with 5 changed below; longer ones have a part of 13 to 25 that meets the rule
        assert all(any(fits(m, a) for m in masks) for a in changed(n, n // 5)), n
    assert all(any(fits(m, a) for m in masks) for a in changed(25, 5))
    for words, share, most in ((8, "0.75", 13), (6, "0.6", 11), (5, "1", 9)):
        other = decontaminate.seeds(words, float(share))
        for n in range(words, most + 1):
            assert all(any(fits(m, a) for m in other) for a in changed(n, int(n * (1 - Fraction(share)))))


def test_short_items_by_masks_of_their_own_length():
    for n in range(5, 13):
        masks = decontaminate.whole_seeds(n, 0.8)
        assert {len(m) for m in masks} == {n}
        for agree in changed(n, n // 5):
            assert any(fits(m, agree) for m in masks)
            assert [f[2:] for f in leaks(agree)] == [(2, n, n - n // 5)]
        assert not any(leaks(agree) for agree in changed(n, n // 5 + 1))


def test_substitutions_inside_a_passage_are_found():
    for n, d in ((13, 2), (15, 3), (16, 3), (17, 3)):
        inside = [a for a in changed(n, d) if a[0] == a[-1] == "1"]
        assert len(inside) == {13: 55, 15: 286, 16: 364, 17: 455}[n]
        assert all(leaks(a) for a in inside)
