"""Kernels against brute force, the worked examples, and the counting identities."""

import random

import numpy as np
import pytest
from hypothesis import given
from hypothesis import strategies as st

from pairdist.functions.kernels import Memo, Trie, apply_script, bit_blocks, block_histogram, distance_table, edit_script, memo_distance, row_distance, trie_block

SHORT = st.text("ab𝒳é", max_size=6)


def recursion(s, t):
    if not s or not t:
        return len(s) + len(t)
    return min(recursion(s[:-1], t[:-1]) + (s[-1] != t[-1]), recursion(s[:-1], t) + 1, recursion(s, t[:-1]) + 1)


@given(SHORT, SHORT)
def test_all_kernels_agree_with_the_recursion(s, t):
    want = recursion(s[:5], t[:5])
    s, t = s[:5], t[:5]
    assert memo_distance(s, t) == row_distance(s, t) == want
    assert trie_block(Trie([s]), Trie([t]))[0, 0] == want
    script = edit_script(s, t)
    assert apply_script(s, script) == t and sum(x["op"] != "keep" for x in script) == want


@given(SHORT, SHORT, SHORT)
def test_metric_axioms(a, b, c):
    d = row_distance
    assert d(a, b) == d(b, a) and (d(a, b) == 0) == (a == b)
    assert d(a, c) <= d(a, b) + d(b, c) and abs(len(a) - len(b)) <= d(a, b) <= max(len(a), len(b))


@pytest.mark.parametrize(("s", "t", "d"), [("tea", "pet", 2), ("leven", "meilen", 3), ("leven", "meilens", 4), ("levens", "meilen", 4), ("levens", "meilens", 3), ("levenshtein", "meilenstein", 4), ("mad", "laughter", 7), ("madness", "laugh", 6), ("", "", 0), ("", "ab", 2), ("𝒳", "a", 1)])
def test_worked_examples(s, t, d):
    assert memo_distance(s, t) == d


def test_table_of_the_figure():
    cells = {(s, t): d for _, _, s, t, d in distance_table("levenshtein", "meilenstein")}
    assert len(cells) == 121 and all(row_distance(s, t) == d for (s, t), d in cells.items())


@given(st.text("abc", min_size=1, max_size=8), st.text("abc", min_size=1, max_size=8))
def test_fresh_memo_counters(s, t):
    m, n, memo = len(s), len(t), Memo()
    memo.distance(s, t)
    assert memo.counters() == {"pairs": 1, "misses": m * n, "base": 2 * (m + n) - 1, "hits": 2 * (m - 1) * (n - 1), "calls": 3 * m * n + 1}


@given(st.lists(st.tuples(st.text("ab", min_size=1, max_size=5), st.text("ab", min_size=1, max_size=5)), min_size=1, max_size=6))
def test_shared_memo_counts_prefix_pairs_in_any_order(pairs):
    cells = {(s[:i], t[:j]) for s, t in pairs for i in range(1, len(s) + 1) for j in range(1, len(t) + 1)}
    counted = []
    for order in (pairs, pairs[::-1]):
        memo = Memo()
        for s, t in order:
            assert memo.distance(s, t) == row_distance(s, t)
        assert memo.misses == len(cells) and memo.calls == len(pairs) + 3 * memo.misses
        assert memo.hits == memo.calls - memo.misses - memo.base
        counted.append(memo.counters())
    assert counted[0] == counted[1]


def test_group_of_two_pairs():
    memo = Memo()
    assert (memo.distance("mad", "laughter"), memo.distance("madness", "laugh")) == (7, 6)
    assert (memo.misses, memo.hits) == (44, 61)


def test_memo_cap_costs_reuse_only():
    memo = Memo(max_cells=5)
    assert [memo.distance(s, t) for s, t in (("abcd", "abdc"), ("abce", "abd"), ("xyz", "xz"))] == [2, 2, 1]


def test_block_of_long_and_empty_strings():
    strings = ["", "a" * 300, "ab" * 130, "b"]
    got = trie_block(Trie(strings), Trie(strings))
    assert got.dtype == np.uint16 and all(got[i, j] == row_distance(a, b) for i, a in enumerate(strings) for j, b in enumerate(strings))


@pytest.mark.parametrize("sizes", [(0, 6), (0, 20), (30, 70), (100, 200), (200, 300)])
@pytest.mark.parametrize("lead", [0, 2])
def test_bit_vectors_equal_rows_of_the_table(sizes, lead):
    rng = random.Random(sum(sizes))
    one, two = (sorted({"".join(rng.choices("abcé𝒳\0", k=rng.randint(*sizes))) for _ in range(24 if sizes[1] < 100 else 5)}) for _ in range(2))
    for a, b in ((one, two), (two, None), (["same" + s for s in one], None), (one, [s[:5] for s in two])):
        want = [row_distance(s, t) for i, s in enumerate(a) for t in (a[i + 1 :] if b is None else b)]
        found = block_histogram(a, b, lead)
        assert found.tolist() == np.bincount(want, minlength=len(found)).tolist()
        for rows, places, distances, _ in bit_blocks(a, b, lead):
            other = a if b is None else b
            assert distances.tolist() == [[row_distance(a[r], other[p]) for p in places] for r in rows]


def test_empty_blocks_have_no_pairs():
    assert not block_histogram([]).any() and not block_histogram([""]).any() and not block_histogram(["a"], []).any()
