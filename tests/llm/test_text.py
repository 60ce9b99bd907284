"""Words, windows and sets of whole batches against regular expressions."""

from __future__ import annotations

import pyarrow as pa
import pytest
from hypothesis import given, settings
from hypothesis import strategies as st

from tests.llm.fixtures import TEXTS, WORD, shingles
from toptree.llm import textnp


def words_of(texts, **options):
    out = []
    for _, data, offsets in textnp.blocks(pa.array(texts, pa.string())):
        w = textnp.split_words(data, offsets, **options)
        raw = data.tobytes()
        out += [[raw[a:b] for a, b in zip(w.start[i:j], w.end[i:j], strict=True)] for i, j in zip(w.first[:-1], w.first[1:], strict=True)]
    return out


def test_words():
    assert words_of(TEXTS) == [[w.encode() for w in WORD.findall(t or "")] for t in TEXTS]


@settings(max_examples=60, deadline=None)
@given(st.lists(st.one_of(st.none(), st.text(alphabet="aB \n\t\x0bé字🙂.#", max_size=40)), max_size=8))
def test_words_of_any_text(texts):
    assert words_of(texts) == [[w.encode() for w in WORD.findall(t or "")] for t in texts]


@pytest.mark.parametrize("k", [1, 2, 4, 5])
def test_sets(k):
    sizes = []
    for _, data, offsets in textnp.blocks(pa.array(TEXTS, pa.string())):
        sizes += [len(h) for h in textnp.shingle_sets(textnp.split_words(data, offsets, lower=True), k)]
    assert sizes == [len(shingles(t, k)) for t in TEXTS]


@settings(max_examples=60, deadline=None)
@given(st.lists(st.text(alphabet="ab ", max_size=30), max_size=6), st.integers(1, 5))
def test_sets_of_few_letters(texts, k):
    """Texts of two letters have many permuted runs; equal counts mean no two runs share a hash."""
    sizes = []
    for _, data, offsets in textnp.blocks(pa.array(texts, pa.string())):
        sizes += [len(h) for h in textnp.shingle_sets(textnp.split_words(data, offsets), k)]
    assert sizes == [len(shingles(t, k)) for t in texts]


def test_hashes_do_not_depend_on_the_batch():
    alone = [h.tolist() for t in TEXTS for _, d, o in textnp.blocks(pa.array([t], pa.string())) for h in textnp.shingle_sets(textnp.split_words(d, o), 3)]
    together = [h.tolist() for _, d, o in textnp.blocks(pa.array(TEXTS, pa.string())) for h in textnp.shingle_sets(textnp.split_words(d, o), 3)]
    assert alone == together


def test_segments_change_nothing(monkeypatch):
    """Words, owners and hashes of long texts do not depend on where they are cut."""
    whole = [(w.start.tolist(), w.end.tolist(), w.hash.tolist(), w.first.tolist()) for _, d, o in textnp.blocks(pa.array(TEXTS)) for w in [textnp.split_words(d, o)]]
    for size in (1, 7, 1000):
        monkeypatch.setattr(textnp, "SEGMENT", size)
        assert whole == [(w.start.tolist(), w.end.tolist(), w.hash.tolist(), w.first.tolist()) for _, d, o in textnp.blocks(pa.array(TEXTS)) for w in [textnp.split_words(d, o)]]


def test_memory_of_a_very_long_text():
    """Splitting a text of 24 MB stays within 12 bytes a byte, besides the working space of a segment."""
    import tracemalloc

    from toptree.llm import quality_rules

    data = pa.array(["some words of a very long text " * 800_000])
    ((_, raw, offsets),) = textnp.blocks(data)
    tracemalloc.start()
    words = textnp.split_words(raw, offsets)
    assert len(words.hash) == 7 * 800_000 and tracemalloc.get_traced_memory()[1] < 12 * len(raw) + 60 * textnp.SEGMENT
    tracemalloc.reset_peak()
    quality_rules.measures(raw, offsets, (5,))
    peak = tracemalloc.get_traced_memory()[1]
    tracemalloc.stop()
    assert peak < 8 * len(raw) + 180 * len(words.hash) + 60 * textnp.SEGMENT
