"""Variety and repeated lines are judged in texts of any length."""

import random

import numpy as np
import pytest

from peerjoin.llm.quality import RULES, Texts


def rejected(rule, *texts):
    data = [t.encode() for t in texts]
    t = Texts(np.frombuffer(b"".join(data), np.uint8), np.r_[0, np.cumsum([len(d) for d in data])])
    return RULES[rule](t, t.base()).tolist()


def drawn(n, vocabulary, seed=1):
    return " ".join(random.Random(seed).choices([f"w{i}" for i in range(vocabulary)], k=n))


@pytest.mark.parametrize("n", [4_900, 5_000, 6_000, 20_000, 60_500])
def test_few_words_are_little_variety_at_any_length(n):
    assert rejected("little_variety", drawn(n, 40), drawn(300, 90), drawn(n, 3_000), drawn(n, 150)) == [True, False, False, True]


def test_half_of_a_long_text_may_be_poor():
    assert rejected("little_variety", drawn(12_000, 40) + " " + drawn(8_000, 2_000), drawn(8_000, 40) + " " + drawn(12_000, 2_000)) == [True, False]


def test_blank_lines_do_not_hide_repeated_ones():
    assert rejected("mostly_repeated_lines", "\n\n".join(["same words again"] * 40), "\n\n".join(f"line {i}" for i in range(40)), "") == [True, False, False]
