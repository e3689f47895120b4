"""Random runs beside words, of letters alone, and long names."""

import random
import string
import time

from treematch.llm import secrets
from treematch.llm.encoding import vocabulary


def test_keys_of_letters_and_keys_beside_words():
    scan, rng = secrets.scanner(vocabulary("byte_bpe_50k.tiktoken")), random.Random(3)
    for letters in (string.ascii_letters, string.ascii_letters + string.digits):
        keys = ["".join(rng.choice(letters) for _ in range(32)) for _ in range(60)]
        for before in ("", "documentation/configuration/authentication/"):
            texts = [f"see {before}{k} here" for k in keys]
            assert sum(any(t[a:b].endswith(k) for a, _, b in scan(t)[1]) for t, k in zip(texts, keys, strict=True)) >= 59
    for name in ("documentation/configuration/authentication", "internationalisation_of_words_2024", "DocumentationOfTheConfiguration"):
        assert scan(name)[1] == []


def test_long_runs_end_soon():
    scan, start = secrets.scanner(vocabulary("byte_bpe_50k.tiktoken")), time.monotonic()
    scan("abcdefghijklmnopqrstuvwxyz" + "2Go")
    scan("abcdefghijklmnopqrstuvwxyz" * 400 + "2Go")
    assert time.monotonic() - start < 20
