"""Deep-shallow sorting of suffixes, in numpy as far as it goes.

Suffixes are first ordered by multikey quicksort to a shallow depth: eight bytes are one key, each group is parted around a pivot
of its own into smaller, equal and larger ones, all groups at once, and only what is equal goes on to the next eight bytes. Groups that share the whole shallow prefix are ordered by
blind tries: a trie keeps only branching places and characters, is descended without looking at what lies between, and
one comparison with the leaf that is reached tells where the new suffix branches off.
"""

from __future__ import annotations

import numpy as np

WORD = 8


class BlindTrie:
    """Byte strings of one length; equal strings share a leaf."""

    def __init__(self):
        self.root: list | None = None  # a leaf is [string, members]; a node is (depth, {byte: child}) as [depth, dict]

    def insert(self, s: bytes, member: int) -> None:
        if self.root is None:
            self.root = [s, [member]]
            return
        node = self.root
        while isinstance(node[0], int):  # blind: only branching bytes are looked at
            node = node[1].get(s[node[0]]) or next(iter(node[1].values()))
        leaf = node[0]
        if leaf == s:
            node[1].append(member)
            return
        depth = next(i for i, (a, b) in enumerate(zip(leaf, s)) if a != b)
        parent, node = None, self.root
        while isinstance(node[0], int) and node[0] < depth:
            parent, node = node, node[1][s[node[0]]]
        if isinstance(node[0], int) and node[0] == depth:
            node[1][s[depth]] = [s, [member]]
            return
        new = [depth, {s[depth]: [s, [member]], leaf[depth]: node}]
        if parent is None:
            self.root = new
        else:
            parent[1][s[parent[0]]] = new

    def leaves(self):
        """Members of equal strings, in order of the strings."""
        stack = [self.root] if self.root is not None else []
        while stack:
            node = stack.pop()
            if isinstance(node[0], int):
                stack.extend(node[1][c] for c in sorted(node[1], reverse=True))
            else:
                yield node[1]


def deep_shallow_sort(text: bytes, starts: np.ndarray, length: int, shallow: int = 40, owners: np.ndarray | None = None, apart: np.ndarray | None = None) -> tuple[np.ndarray, np.ndarray]:
    """Order of the suffixes at starts by their first length bytes, and the number of the class of equal ones of each in that order.

    All suffixes have at least length bytes. With owners, only classes of several owners matter: a group of
    one owner is not ordered any further and left out of the result. With apart (a number for each suffix, equal ones in a row), suffixes are
    ordered among those of their number only, one such group behind the other.
    """
    shallow = min(shallow, length) // WORD * WORD
    words = np.ndarray((max(0, len(text) - WORD + 1),), ">u8", text, strides=(1,))
    order = np.arange(len(starts))
    group = np.zeros(len(starts), np.int64)  # place of each suffix's group in the full order
    if apart is not None and len(starts):
        first = np.flatnonzero(np.append(True, apart[1:] != apart[:-1]))
        group = np.repeat(first, np.diff(np.append(first, len(starts))))
    depth = np.zeros(len(starts), np.int64)
    done: list[tuple[np.ndarray, np.ndarray]] = []  # members and their final place
    deep: list[tuple[np.ndarray, np.ndarray]] = []
    if not shallow:
        deep.append((order, group))
        order = order[:0]
    while len(order):
        order, group, depth = _partitioned(words, starts, order, group, depth)
        first = np.flatnonzero(np.append(True, group[1:] != group[:-1]))
        size = np.diff(np.append(first, len(order)))
        if owners is None:
            alone = size == 1
        else:
            own = owners[order]
            alone = np.minimum.reduceat(own, first) == np.maximum.reduceat(own, first)
        alone = np.repeat(alone, size)
        if owners is None:
            done.append((order[alone], group[alone]))
        full = ~alone & (depth >= shallow)
        deep.append((order[full], group[full]))
        more = ~alone & (depth < shallow)
        order, group, depth = order[more], group[more], depth[more]
    order, group = (np.concatenate(x) for x in zip(*deep)) if deep else (order, group)
    by = np.argsort(group, kind="stable")
    order, group = order[by], group[by]
    rest = length - shallow
    done.append(_deep(text, starts, order, group, group, shallow, rest, owners) if len(order) and rest else (order, group))
    members, place = (np.concatenate(x) for x in zip(*done))
    by = np.argsort(place, kind="stable")
    members, place = members[by], place[by]
    return members, (np.cumsum(np.diff(place, prepend=-1) != 0) - 1 if len(place) else place)


def _partitioned(words, starts, order, group, depth):
    """One step of multikey quicksort in all groups at once: around a pivot word of each group, smaller, equal and larger suffixes become
    groups of their own, and the equal ones go on a word deeper. Groups lie together, in order."""
    first = np.flatnonzero(np.append(True, group[1:] != group[:-1]))
    size = np.diff(np.append(first, len(order)))
    key = words[starts[order] + depth].astype(np.uint64)
    a, b, c = key[first], key[first + size // 2], key[first + size - 1]
    pivot = np.repeat(np.maximum(np.minimum(a, b), np.minimum(np.maximum(a, b), c)), size)  # the median of three
    less, equal = key < pivot, key == pivot
    before_less, before_equal = np.cumsum(less) - less, np.cumsum(equal) - equal
    at = np.arange(len(order))
    n_less, n_equal = (np.add.reduceat(x.astype(np.int64), first) for x in (less, equal))
    head = np.repeat(first, size)
    own = lambda x: x - np.repeat(x[first], size)  # noqa: E731  # counted from the start of the group
    rank_less, rank_equal = own(before_less), own(before_equal)
    rank_more = at - head - rank_less - rank_equal
    n_less, n_equal = np.repeat(n_less, size), np.repeat(n_equal, size)
    inside = np.where(less, rank_less, np.where(equal, n_less + rank_equal, n_less + n_equal + rank_more))
    sub = np.where(less, 0, np.where(equal, n_less, n_less + n_equal))
    to = head + inside
    out = [np.empty_like(x) for x in (order, group, depth)]
    for x, y in zip(out, (order, group + sub, depth + WORD * equal)):
        x[to] = y
    return out


def _deep(text, starts, order, group, base, shallow, rest, owners):
    """Blind tries for the groups whose remaining bytes are not all equal."""
    raw = np.frombuffer(text, np.uint8)
    firsts = np.flatnonzero(np.diff(group, prepend=-1))
    size = np.diff(np.append(firsts, len(group)))
    head = np.repeat(order[firsts], size)
    differs = np.zeros(len(order), bool)
    for i in range(rest):
        differs |= raw[starts[order] + shallow + i] != raw[starts[head] + shallow + i]
    mixed = np.logical_or.reduceat(differs, firsts)
    out_order, out_base = [order[np.repeat(~mixed, size)]], [base[np.repeat(~mixed, size)]]
    members, places = [], []
    at = starts + shallow
    for f, n in zip(firsts[mixed].tolist(), size[mixed].tolist()):
        trie = BlindTrie()
        own = order[f : f + n].tolist()
        for m in own:
            a = int(at[m])
            trie.insert(text[a : a + rest], m)
        k = int(base[f])
        for leaf in trie.leaves():
            if owners is None or len({int(owners[m]) for m in leaf}) > 1:
                members += leaf
                places += [k] * len(leaf)
            k += len(leaf)
    out_order.append(np.array(members, np.int64))
    out_base.append(np.array(places, np.int64))
    return np.concatenate(out_order), np.concatenate(out_base)
