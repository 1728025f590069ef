"""The quick check for spaces that chunks may not be cut at, and exact starts of windows, against plain definitions."""

import itertools
import re

import numpy as np

from edge_credit.llm import codec, packing


def test_unsure_spaces_by_definition():
    plain = re.compile(r"(?:\s|^) (?!\S)").search
    for size in range(7):
        for letters in itertools.product(" a\n ", repeat=size):
            assert bool(codec.UNSURE_SPACE("".join(letters))) == bool(plain("".join(letters)))
    # begins with the blank itself: the scan looks at blanks only, which the pattern before did not
    assert codec.UNSURE_SPACE.__self__.pattern.startswith(" ")


def test_power_of_two_windows_are_found():
    """Windows of 8 and 4 cost no padding, which the places allow; any other way pads."""
    places, costs = np.array([0, 3, 8, 9, 12]), np.array([0, 0, 0, 0, 0])
    assert packing.best_cuts(places, costs, 16) in ([8, 12], [12])
    assert packing.best_cuts(places, costs, 9) == [8, 12]
    assert packing.best_cuts(np.array([0]), np.array([0]), 16) == []
