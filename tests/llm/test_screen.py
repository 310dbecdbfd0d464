"""The screen before the exact comparison of near-duplicates."""

from math import comb

from tradeoff_ranges.llm import neardup


def test_screen_misses_less_than_the_bands():
    least = neardup.screen(96, 0.8)
    assert sum(comb(96, k) * 0.8**k * 0.2 ** (96 - k) for k in range(least)) < (1 - 0.8**4) ** 24
