import numpy as np
from hypothesis import given, settings
from hypothesis import strategies as st

from uncertain_rank.llm.anchors import find_anchors
from uncertain_rank.llm.suffix_sort import BlindTrie, repeated_windows, sort_windows


@settings(max_examples=200, deadline=None)
@given(st.lists(st.text("ab", min_size=12, max_size=12), min_size=1, max_size=30))
def test_blind_trie_orders_and_tells_equal_strings(strings):
    trie = BlindTrie(12)
    leaf = [trie.insert(s.encode()) for s in strings]
    assert all((leaf[i] == leaf[j]) == (strings[i] == strings[j]) for i in range(len(strings)) for j in range(i))
    assert [trie.leaves[k].decode() for k in trie.ordered()] == sorted(set(strings))


@settings(max_examples=100, deadline=None)
@given(st.text("ab", min_size=40, max_size=200), st.integers(1, 3))
def test_repeated_windows_match_counting(text, buckets):
    raw, window = text.encode(), 34
    starts = np.arange(max(len(raw) - window + 1, 0))
    bucket = starts % buckets
    found = repeated_windows(raw, starts, np.ones(len(starts), int), bucket, window)
    keys = [(b, raw[s : s + window]) for s, b in zip(starts, bucket)]
    assert found.tolist() == [keys.count(k) > 1 for k in keys]


@settings(max_examples=100, deadline=None)
@given(st.text("ab", min_size=70, max_size=400), st.integers(1, 3), st.sampled_from([5, 20, 60]))
def test_windows_come_in_order(text, buckets, window):
    raw = (text[:50] + text).encode()
    starts = np.arange(len(raw) - window + 1)
    bucket = starts % buckets
    order, run = sort_windows(raw, starts, bucket, window)
    keys = [(bucket[i], raw[starts[i] : starts[i] + window]) for i in order]
    assert sorted(order.tolist()) == starts.tolist() and keys == sorted(keys)
    assert all((run[i] == run[i + 1]) == (keys[i] == keys[i + 1]) for i in range(len(keys) - 1))


@settings(max_examples=100, deadline=None)
@given(st.lists(st.text("abc", max_size=60), max_size=6))
def test_every_window_has_one_anchor_and_equal_windows_the_same(texts):
    raw = np.frombuffer("".join(texts).encode(), np.uint8)
    offsets = np.concatenate([[0], np.cumsum([len(t) for t in texts])]).astype(np.int64)
    found = find_anchors(raw, offsets, 20, 6)
    owner = {}
    for h, place, low, high in zip(found.hash, found.place, found.low, found.high):
        for s in range(low, high + 1):
            assert s not in owner
            owner[s] = (int(h), int(place) - s)
    starts = [int(o) + k for o, t in zip(offsets, texts) for k in range(len(t) - 19)]
    assert sorted(owner) == sorted(starts)
    whole, seen = raw.tobytes(), {}
    for s in starts:
        assert seen.setdefault(whole[s : s + 20], owner[s]) == owner[s]
