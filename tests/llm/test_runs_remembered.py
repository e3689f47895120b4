"""The lower-casing vocabulary remembers runs without white space as a whole."""

import numpy as np

from treematch.llm import encoding


def test_runs_are_cut_once():
    path = encoding.vocabulary("word_bpe_49k.json")
    encode = encoding.word_encoder(path)
    memo = encoding._pieces(path)
    for text in ("It's Über-fine, it's 12.5%\tor\nIt's", "a\x1cb \x1d c\x1e\x1fd'll x", "\x85a\xa0b", " \t\n", "x" * 5000 + ",y"):
        assert encode(text) == memo.whole(text), text
    runs = memo.runs.__self__
    assert {"it's", "über-fine,", "12.5%"} <= set(runs) and "a\x1cb" not in runs
    assert np.frombuffer(encode("It's it's"), "<u4").tolist() == 2 * np.frombuffer(runs["it's"], "<u4").tolist()
