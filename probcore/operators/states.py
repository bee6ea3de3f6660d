"""Vector kernels for degree probabilities: many vertices of one k at a time.

Rows are padded with edges of probability zero, which leave a state unchanged.
The cells of a state are updated together for each edge, and the edges of all
rows step in time, so the inner work is one array operation.
"""

from __future__ import annotations

import numpy as np


def pad(lists: list[np.ndarray]) -> np.ndarray:
    out = np.zeros((len(lists), max((len(x) for x in lists), default=0)))
    for row, x in zip(out, lists, strict=True):
        row[:len(x)] = x
    return out


def start(rows: int, k: int, dtype=np.float64) -> np.ndarray:
    st = np.zeros((rows, k + 1), dtype)
    st[:, 0] = 1
    return st


def step(st: np.ndarray, p: np.ndarray) -> None:
    """Fold one edge into each row's state; the last cell absorbs."""
    p = p[:, None]
    gain = st[:, :-1] * p
    st[:, :-1] -= gain
    st[:, 1:] += gain


def step_exact(st: np.ndarray, p: np.ndarray) -> np.ndarray:
    """As step, by products only: no cell is the difference of two."""
    p = p[:, None].astype(st.dtype)
    out = st * (1 - p)
    out[:, -1] = st[:, -1]
    out[:, 1:] += st[:, :-1] * p
    return out


def fold(probs: np.ndarray, k: int, dtype=np.float64) -> np.ndarray:
    """States of padded rows of probabilities; ends once more edges change no row."""
    return _folded(probs, k, dtype)[0]


def _folded(probs: np.ndarray, k: int, dtype=np.float64) -> tuple[np.ndarray, int]:
    """As fold, with the number of columns that were folded."""
    st = start(len(probs), k, dtype)
    for j in range(probs.shape[1]):
        st = step_exact(st, probs[:, j])
        if j % 64 == 63 and st[:, :k].sum(axis=1).max(initial=0) <= SETTLED:
            return st, j + 1
    return st, probs.shape[1]


def states_of(lists: list[np.ndarray], k: int) -> np.ndarray:
    """States of lists; those of like length are folded together."""
    st = start(len(lists), k)
    klass = np.array([(len(x) - 1).bit_length() if len(x) else -1 for x in lists])
    for c in np.unique(klass[klass >= 0]):
        at = np.flatnonzero(klass == c)
        st[at] = fold(pad([lists[i] for i in at]), k)
    return st


#: Cells times edges up to which a plain loop is faster than array operations.
SHORT = 256
#: Chance of fewer than k edges under which more edges don't change the absorbing cell.
SETTLED = 1e-18
#: Edges that running sums take at a time, and the least chance of no edge among them: quotients by it stay in the range of doubles.
LONG, LEAST = 256, 1e-200


def short_tail(probs: list[float], k: int) -> float:
    """Cell by cell and edge by edge."""
    if len(probs) < k:
        return 0.0
    st = [1.0] + [0.0] * k
    for p in probs:
        st[k] += st[k - 1] * p
        for j in range(k - 1, 0, -1):
            st[j] = st[j] * (1 - p) + st[j - 1] * p
        st[0] *= 1 - p
    return st[k]


def long_states(lists: list[np.ndarray], k: int, used: np.ndarray | None = None) -> np.ndarray:
    """States of lists: for each cell a running sum over the edges, LONG of them at a time.

    With q_i the chance of none of the first i edges, cell j after i edges is q_i times
    the sum of what cell j - 1 gave, each over its q; all terms are positive. Lists with
    sure edges are folded edge by edge. A list ends once fewer than k edges are as good
    as impossible, so a hub costs no more than the edges that decide; `used` gets their
    number for each list, from which on edges may come or go without changing the state.
    """
    st = start(len(lists), k)
    size = np.array([len(x) for x in lists], np.int64)
    due = np.array([len(x) > 0 and x.max() < 1 for x in lists], bool)
    for i in np.flatnonzero(~due & (size > 0)):
        own, n = _folded(lists[i][None, :], k)
        st[i] = own[0]
        if used is not None:
            used[i] = n
    at, begin = np.flatnonzero(due), 0
    while len(at):
        p = pad([lists[i][begin:begin + LONG] for i in at])
        q = np.cumprod(1 - p, axis=1)
        low = q.min(axis=0)
        if low[-1] < LEAST:
            cut = max(1, int(np.searchsorted(-low, -LEAST)))
            p, q = p[:, :cut], q[:, :cut]
        own, ratio, before = st[at], p / q, np.ones_like(q)
        before[:, 1:] = q[:, :-1]
        run = np.empty((len(at), p.shape[1] + 1))
        now = own[:, :1] * before  # a cell's values before each edge
        own[:, 0] *= q[:, -1]
        for j in range(1, k):
            run[:, 0] = own[:, j]
            np.multiply(now, ratio, out=run[:, 1:])
            np.cumsum(run, axis=1, out=run)
            now = run[:, :-1] * before
            own[:, j] = run[:, -1] * q[:, -1]
        own[:, k] += (now * p).sum(axis=1)
        st[at] = own
        begin += p.shape[1]
        if used is not None:
            used[at] = begin
        at = at[(size[at] > begin) & (own[:, :k].sum(axis=1) > SETTLED)]
    return st


def tails(lists: list[np.ndarray], k: int, dtype=np.float64, used: np.ndarray | None = None) -> np.ndarray:
    """At least k edges, for each list of probabilities; lists of like length are folded together, unless they are few and short, or long. `used` as in long_states, left as it is for lists that are used whole."""
    out = np.zeros(len(lists))
    if k <= 0:
        return out + 1
    size = np.array([len(x) for x in lists])
    if dtype == np.float64:
        few = len(lists) <= 16
        if few and size.max(initial=0) * k <= SHORT:
            return np.array([short_tail(x.tolist(), k) for x in lists])
        own = np.flatnonzero((size >= k) & ((size > LONG) | few))
        if len(own):
            ends = size[own]
            out[own] = long_states([lists[i] for i in own], k, ends)[:, k]
            if used is not None:
                used[own] = ends
            size[own] = 0
    klass = np.where(size < k, -1, np.ceil(np.log2(np.maximum(size, 1))).astype(int))
    for c in np.unique(klass[klass >= 0]):
        at = np.flatnonzero(klass == c)
        st, n = _folded(pad([lists[i] for i in at]), k, dtype)
        out[at] = st[:, k]
        if used is not None:
            used[at] = n
    return out


def merge(a: np.ndarray, b: np.ndarray) -> np.ndarray:
    """States of disjoint edge sets to that of their union: a convolution cut at k with an exact absorbing cell."""
    k = a.shape[-1] - 1
    out = np.zeros_like(a)
    for i in range(k):
        out[..., i:k] += a[..., i:i + 1] * b[..., :k - i]
        # Pairs that reach k together: i from one side, k - i or more, but not yet absorbed, from the other.
        if i:
            out[..., k] += a[..., i] * b[..., k - i:k].sum(axis=-1)
    out[..., k] += a[..., k] + b[..., k] - a[..., k] * b[..., k]
    return out


def merge_all(states: list[np.ndarray]) -> np.ndarray:
    """Pairwise, level by level; an odd one is carried to the next level."""
    while len(states) > 1:
        states = [merge(states[i], states[i + 1]) if i + 1 < len(states) else states[i] for i in range(0, len(states), 2)]
    return states[0]


def group_size(k: int, width: int = 32) -> int:
    """The smallest power of two that is k or more, at most `width`."""
    return min(1 << max(0, (k - 1).bit_length()), width)


def split_tail(probs: np.ndarray, k: int, width: int = 32) -> float:
    """Edges dealt round robin to as many groups as fit the width, folded apart, merged in a tree."""
    groups = width // group_size(k, width)
    return merge_all([fold(probs[None, g::groups], k) for g in range(groups)])[0, k] if len(probs) >= k else 0.0


def split_tails(lists: list[np.ndarray], k: int, width: int = 32, used: np.ndarray | None = None) -> np.ndarray:
    """split_tail of many lists: the groups of all lists of like length fold together, and their trees merge level by level."""
    groups = width // group_size(k, width)
    out = np.zeros(len(lists))
    size = np.array([len(x) for x in lists])
    klass = np.where(size < k, -1, np.ceil(np.log2(np.maximum(size, 1))).astype(int))
    for c in np.unique(klass[klass >= 0]):
        at = np.flatnonzero(klass == c)
        probs = pad([lists[i] for i in at])
        probs = np.pad(probs, ((0, 0), (0, -probs.shape[1] % groups)))
        dealt = probs.reshape(len(at), -1, groups).transpose(0, 2, 1).reshape(len(at) * groups, -1)
        st, n = _folded(dealt, k)
        if used is not None:
            used[at] = n * groups
        st = st.reshape(len(at), groups, k + 1)
        out[at] = merge_all([st[:, g] for g in range(groups)])[:, k]
    return out


def chunk_tails(lists: list[np.ndarray], k: int, c: int = 32, used: np.ndarray | None = None) -> np.ndarray:
    """chunk_tail of many lists; those within one run fold together, and so do the first runs of the others."""
    out, whole = np.zeros(len(lists)), [i for i, x in enumerate(lists) if len(x) <= c * k]
    ends = np.array([len(x) for x in lists], np.int64)
    own = ends[whole]
    out[whole] = tails([lists[i] for i in whole], k, used=own)
    ends[whole] = own
    rest = sorted(set(range(len(lists))) - set(whole))
    if rest:
        own = np.full(len(rest), c * k)
        for i, st, n in zip(rest, long_states([lists[i][:c * k] for i in rest], k, own), own, strict=True):
            out[i], more = _merged_tail(st, lists[i], k, c)
            ends[i] = more or n
    if used is not None:
        used[:] = ends
    return out


def chunk_tail(probs: np.ndarray, k: int, c: int = 32) -> float:
    """Edges cut into runs of c * k, folded apart, merged from the first on until more edges change nothing."""
    return _merged_tail(long_states([probs[:c * k]], k)[0], probs, k, c)[0] if len(probs) >= k else 0.0


def _merged_tail(first: np.ndarray, probs: np.ndarray, k: int, c: int) -> tuple[float, int]:
    """The tail, and how many edges it took if the first run was not enough, else 0."""
    st, size, taken = first[None, :], c * k, 0
    for i in range(size, len(probs), size):
        if st[0, :k].sum() <= SETTLED:
            break
        st, taken = merge(st, long_states([probs[i:i + size]], k)), i + size
    return st[0, k], taken


def edge_tails(lists: list[np.ndarray], k: int) -> np.ndarray:
    """As tails, with every edge sending to the state of its end: the n-th edges of all ends go together, and nothing is padded."""
    size = np.array([len(x) for x in lists], np.int64)
    st = start(len(lists), k)
    if size.sum():
        end, p = np.repeat(np.arange(len(lists)), size), np.concatenate(lists)
        nth = np.arange(len(p)) - np.repeat(np.cumsum(size) - size, size)
        order = np.argsort(nth, kind="stable")
        cut = np.searchsorted(nth[order], np.arange(size.max() + 1))
        for a, b in zip(cut[:-1], cut[1:], strict=True):
            to = end[order[a:b]]
            st[to] = step_exact(st[to], p[order[a:b]])
    return np.where(size >= k, st[:, k], 0.0)


def lane_tail(probs: np.ndarray, k: int, lanes: int = 32) -> float:
    """Cells dealt round robin to lanes that step together, then lane sums joined by one reducer."""
    if len(probs) < k:
        return 0.0
    st = fold(probs[None, :], k)[0]
    partial = [st[lane:k:lanes].sum() for lane in range(min(lanes, k))]
    return float(st[k]) if st[k] < 0.5 else float(max(0.0, 1.0 - sum(partial)))


def best_theta(x: np.ndarray, p: np.ndarray, k: int, st: np.ndarray | None = None) -> tuple[np.ndarray, np.ndarray]:
    """The largest theta with theta <= the chance of k edges to neighbours of value theta or more.

    x, p: padded rows. Neighbours are folded from the largest x on; each place offers
    min(x, tail so far). Also returns the states after all neighbours.
    """
    order = np.argsort(-x, axis=1, kind="stable")
    x, p = np.take_along_axis(x, order, 1), np.take_along_axis(p, order, 1)
    st = start(len(x), k) if st is None else st
    best = np.zeros(len(x))
    for j in range(x.shape[1]):
        st = step_exact(st, p[:, j])
        np.maximum(best, np.minimum(x[:, j], st[:, k]), out=best)
        if (st[:, k] >= x[:, j]).all():
            break
    return best, st
