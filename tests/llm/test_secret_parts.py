"""Random strings beside fixed spans, without digits and of any length."""

import random
import string

from pathcube.llm import secrets

KEY = "Zx9QmL2vT7Rk4Wp8bN5cYh3sJd6Gf1Aq"


def test_every_part_of_a_run_is_tested():
    v = secrets.Vocabulary()
    spans = lambda t: [(a, b) for a, k, b in secrets.scan(t, v)[1] if k == 3]
    assert spans("0123456789abcdef0123456789abcdef01234567/" + KEY) == [(40, 73)]
    assert spans("123e4567-e89b-12d3-a456-426614174000_" + KEY) == [(36, 69)]
    assert spans("qZxWvKjBqXzPfGhTrNmLsDwY") == [(0, 24)]
    rng = random.Random(5)
    long = "".join(rng.choice(string.ascii_letters + string.digits) for _ in range(520))
    assert spans(long) == [(0, 520)]
    for plain in ("internationalization_of_words_and_names", "TheQuickBrownFoxJumpsOverTheLazyDog", "123e4567-e89b-12d3-a456-426614174000", "chapter_12_section_34_page"):
        assert spans(plain) == []
