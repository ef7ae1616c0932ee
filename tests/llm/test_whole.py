"""Whole jobs: no item, no path and no passage is left out."""

import numpy as np
import pytest

from silocard.llm import decontaminate, pieces, toxicity


@pytest.mark.parametrize("size", [1, 2, 5, 15, 16, 40])
def test_items_of_any_size_are_found_in_long_documents(size):
    rng = np.random.default_rng(size)
    items = [np.sort(rng.integers(0, 2**64, size, np.uint64)) for _ in range(400)]
    search = decontaminate.Search(items, 0.8, decontaminate.MISS)
    for i, item in enumerate(items):
        doc = np.unique(np.concatenate((rng.integers(0, 2**64, 1000, np.uint64), item[: -(-8 * size // 10)])))
        assert search.matches(doc) == [(i, -(-8 * size // 10))]


def test_encode_gives_the_best_paths_of_every_text(spark):
    texts = ["the end", "a  b", "one two one two three", "né\nx  y", "", None, "aaaaaaaaaaaaaaaaaaaaaaaaaaaa bbbb", "some words here " * 5]
    model = pieces.read_model()
    lattice = pieces.Lattice(model)
    worth = {i: s for i, s in lattice.pieces.values()}
    got = {r.doc_id: r for r in pieces.encode(spark.createDataFrame(list(enumerate(texts)), "doc_id long, text string"), n=6).collect()}
    for i, text in enumerate(texts):
        want = pieces.nbest(lattice, text or "", 6)
        assert got[i].scores == pytest.approx([s for s, _ in want]) and got[i].changes[0] == []
        paths = [pieces.applied(got[i].ids, [(m.at, m.drop, m.ids) for m in own]) for own in got[i].changes]
        assert len(set(map(tuple, paths))) == len(want)
        for score, ids in zip(got[i].scores, paths):
            assert lattice.decode(np.array(ids, np.int64)).decode() == (text or "")
            assert any(x not in worth for x in ids) or score == pytest.approx(sum(worth[x] for x in ids))
    assert pieces.digest(pieces.encode(spark.createDataFrame([(1, "the end of it")], "doc_id long, text string"))).first().path_hashes[1:]


def test_a_star_completes_ties_one_by_one():
    lattice = pieces.Lattice(pieces.read_model())
    found = pieces.a_star(lattice, pieces.MARK + "ab" * 2000, 8)
    assert len(found) == 8 and [s for s, _ in found] == sorted((s for s, _ in found), reverse=True)


def test_a_passage_of_half_a_window_is_scored_whole():
    start, size, _ = toxicity.windows_of(np.array([0, 500]), toxicity.WINDOW, toxicity.SCORE_STRIDE)
    for a in range(500 - 16):
        assert any(s <= a and a + 16 <= s + n for s, n in zip(start, size))
