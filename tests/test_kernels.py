import time

import numpy as np
import pyarrow as pa
import pytest
from hypothesis import given, settings
from hypothesis import strategies as st

from docsim.functions.arrow import text_buffer
from docsim.functions.fingerprint import seeded_table, table_windows
from docsim.functions.kernels import CONTAINMENT, METHODS, Spec, Windows, chunk_table, signature
from docsim.operators.edits import edit_text


def sets(texts, spec):
    win = Windows(*text_buffer(pa.array(texts, pa.string())), spec.w, spec.fingerprint)
    v, c = signature(win, spec)
    ends = np.cumsum(c)
    return [v[e - n : e] for e, n in zip(ends.tolist(), c.tolist(), strict=True)]


def resemblance(a, b):
    i = len(np.intersect1d(a, b))
    return i / (len(np.union1d(a, b)))


def test_worked_example_of_one_changed_letter():
    a, b = sets(["abcdefghijkl", "abcdeXghijkl"], Spec("exact", 3))
    assert len(a) == len(b) == 10 and len(np.intersect1d(a, b)) == 7
    assert resemblance(a, b) == pytest.approx(7 / 13)


def test_edges():
    texts = ["", None, "a", "ab", "abc", "abcd", "a" * 1000, "é" * 3]
    counts = [len(s) for s in sets(texts, Spec("exact", 3))]
    assert counts == [0, 0, 0, 0, 1, 2, 1, 2]
    for m in METHODS:
        assert [len(s) for s in sets(["ab", None, ""], Spec(m, 3, 2))] == [0, 0, 0]


def test_limits_equal_exact_sets():
    text = ["".join(chr(97 + i * i % 23) for i in range(400))]
    exact = sets(text, Spec("exact", 5))[0]
    assert sets(text, Spec("modsample", 5, 1))[0].tolist() == exact.tolist()
    assert sets(text, Spec("bottomk", 5, 10_000))[0].tolist() == exact.tolist()
    assert sets(text, Spec("bottomk", 5, 7))[0].tolist() == sorted(exact.tolist())[:7]


@settings(max_examples=30, deadline=None)
@given(st.lists(st.text(alphabet="abc é", max_size=60), min_size=1, max_size=6))
def test_a_batch_equals_each_text_alone(texts):
    for m in METHODS:
        spec = Spec(m, 4, 5)
        assert [s.tolist() for s in sets(texts, spec)] == [sets([t], spec)[0].tolist() for t in texts]


def test_modulo_samples_contain_their_parts():
    rng = np.random.default_rng(3)
    whole = "".join(map(chr, rng.integers(97, 123, 5000)))
    a, b = sets([whole, whole[:1200]], Spec("modsample", 20, 25))
    assert len(b) and set(b.tolist()) <= set(a.tolist())
    assert CONTAINMENT == {"modsample", "chunkmin", "chunkhash", "exact"}


@pytest.mark.parametrize("family", ["affine", "remix", "independent"])
def test_vector_agreement_is_unbiased(family):
    rng = np.random.default_rng(1)
    text = "".join(map(chr, rng.integers(97, 123, 4000)))
    twin = edit_text(text, "insert", 30, seed=5)
    true = resemblance(*sets([text, twin], Spec("exact", 20)))
    a, b = sets([text, twin], Spec("minhash", 20, 600, family))
    assert abs((a == b).mean() - true) < 4 * np.sqrt(true * (1 - true) / 600)


def test_spread_edits_follow_the_closed_form():
    rng = np.random.default_rng(2)
    text = "".join(map(chr, rng.integers(0x100, 0x2000, 3000)))
    raw = text.encode()
    for i in (1, 5, 20):
        twin = edit_text(text, "insert", i, spread="uniform")
        got = resemblance(*sets([text, twin], Spec("exact", 20)))
        n = len(raw) - 19
        assert got == pytest.approx((n - i * 19) / (n + i * 21), abs=0.002)


def test_chunks_cover_the_text_and_a_local_edit_spoils_few():
    rng = np.random.default_rng(4)
    lost = []
    for k in range(40):
        text = "".join(map(chr, rng.integers(97, 123, 2000)))
        win = Windows(*text_buffer(pa.array([text])), 20)
        _, number, start, size, digest = chunk_table(win, 100)
        assert number.tolist() == list(range(len(number))) and start[0] == 0
        assert (start[1:] == (start + size)[:-1]).all() and size.sum() == 2000
        other = chunk_table(Windows(*text_buffer(pa.array([edit_text(text, "insert", 1, seed=k)])), 20), 100)[4]
        lost.append(len(np.setdiff1d(digest, other)))
    assert np.median(lost) <= 2


def test_parameters_are_checked():
    for bad in (dict(method="nothing"), dict(method="exact", w=0), dict(method="bottomk", n=0), dict(method="minhash", family="x")):
        with pytest.raises(ValueError):
            Spec(**bad)


def test_edits_are_nested_and_repeatable():
    text = "one two three four five six seven eight nine ten"
    assert edit_text(text, "insert", 3, seed=1) == edit_text(text, "insert", 3, seed=1) != edit_text(text, "insert", 3, seed=2)
    assert len(edit_text(text, "insert", 5)) == len(text) + 10
    assert len(edit_text(text, "remove", 4).split(" ")) == 6
    assert set(edit_text(text, "remove", 4, seed=3).split()) <= set(edit_text(text, "remove", 3, seed=3).split())
    assert edit_text("", "insert", 3) == ""


def independent_vectors(texts, w, n):
    """Every function on every window."""
    raw, offsets = text_buffer(pa.array(texts, pa.string()))
    out = []
    for i in range(n):
        h = table_windows(raw, seeded_table(w, i)) >> np.uint64(1)
        out.append([h[a : b - w + 1].min() for a, b in zip(offsets[:-1], offsets[1:], strict=True) if b - a >= w])
    return np.array(out, np.int64).T.ravel()


@pytest.mark.parametrize("w", [1, 2, 3, 20, 21])
def test_independent_functions_equal_all_windows_in_full(w):
    rng = np.random.default_rng(w)
    texts = [None, "", "é" * 30, "ab" * 4000, "".join(map(chr, rng.integers(97, 700, 9000))), "x", *("".join(map(chr, rng.integers(97, 103, n))) for n in range(40))]
    values, counts = signature(Windows(*text_buffer(pa.array(texts, pa.string())), w), Spec("minhash", w, 7, "independent"))
    assert values.tolist() == independent_vectors(texts, w, 7).tolist() and set(counts.tolist()) == {0, 7}


def test_independent_functions_cost_less_than_a_table_for_each_byte():
    rng = np.random.default_rng(8)
    words = ["".join(map(chr, rng.integers(97, 123, 6))) for _ in range(2000)]
    texts = [" ".join(words[i] for i in rng.integers(0, 2000, 400)) for _ in range(150)]
    win = Windows(*text_buffer(pa.array(texts)), 20)
    spec = Spec("minhash", 20, 84, "independent")
    signature(win, spec)
    began = time.process_time()
    values, _ = signature(win, spec)
    took = time.process_time() - began
    began = time.process_time()
    want = independent_vectors(texts, 20, 84)
    assert values.tolist() == want.tolist() and took < (time.process_time() - began) / 2
