"""The estimated likeness of fingerprints against the exact one, by length of text."""

import random

import numpy as np
import pytest

from packdex.llm import fingerprints


def exact(a, b, width=fingerprints.WIDTH):
    x, y = ({t[k : k + width] for k in range(max(1, len(t) - width + 1))} for t in (a, b))
    return len(x & y) / len(x | y)


@pytest.mark.parametrize(("length", "error"), [(40, 0.15), (60, 0.12), (120, 0.08), (500, 0.05), (2000, 0.03)])
def test_likeness_of_edited_texts(length, error):
    rng, gone, off = random.Random(length), 0, []
    for _ in range(200):
        a, b = ("".join(rng.choice("etaoinshrdlu ") for _ in range(length)) for _ in range(2))
        other = fingerprints.edited(a, b)
        got = fingerprints.likeness(fingerprints.sketch(a), fingerprints.sketch(other))
        off.append(got - exact(a, other))
        gone += got == 0
    assert np.sqrt(np.mean(np.square(off))) <= error and abs(np.mean(off)) <= error / 3 and gone <= 10


def test_short_texts_share_shingles():
    assert exact("a short text of 22 cps", fingerprints.edited("a short text of 22 cps", "x" * 22)) > 0
