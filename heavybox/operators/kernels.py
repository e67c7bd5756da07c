"""Exact placement over arrays: a plane sweep over a balanced tree, for many groups of points at once.

A box is named by its low corner. A point is covered by all boxes whose low corner lies in the rectangle of the box's
sides that ends at the point; a heaviest box is a place of greatest depth of these rectangles. The line moves along y:
a rectangle enters at its low and leaves behind its high edge. Leaves of the tree are the places where a low corner
may stand on the line (the x of points), a node holds the greatest depth below it, without the rectangles that span
all of it. The nodes of a level, of all groups, are worked out together: a node's depth as a function of the line's
place changes only at edges of rectangles that end within it, and is the larger of its children's, each with the
rectangles added that span the child but not the node. So n points take O(n log n), in array operations.

Boxes are canonical: both low edges touch a covered point. Of all heaviest boxes the one with the least x0, then
the least y0, is returned, so every engine gives the same box.
"""

from __future__ import annotations

import numpy as np

NONE = -(1 << 62)  # the depth of a node in which no low corner may stand


def heaviest_box(x: np.ndarray, y: np.ndarray, w: np.ndarray, a: int, b: int, anchors: np.ndarray | None = None) -> tuple[int, int, int] | None:
    """(weight, x0, y0) of one group; ``anchors`` marks points that may set x0."""
    if not len(x) or (anchors is not None and not anchors.any()):
        return None
    _, weight, x0, y0 = heaviest_boxes(np.zeros(len(x), np.int64), x, y, w, a, b, anchors)
    return int(weight[0]), int(x0[0]), int(y0[0])


def heaviest_boxes(group: np.ndarray, x: np.ndarray, y: np.ndarray, w: np.ndarray, a: int, b: int, anchors: np.ndarray | None = None) -> tuple[np.ndarray, np.ndarray, np.ndarray, np.ndarray]:
    """(group, weight, x0, y0) of each group (numbers from 0 on) that has an anchor."""
    x, y, w = (np.asarray(c, np.int64) for c in (x, y, w))
    own = np.ones(len(x), bool) if anchors is None else np.asarray(anchors, bool)

    # leaves: the distinct x of anchors in each group, at places aligned to the width of the group's tree
    xs = np.unique(x[own])
    span = len(xs) + 1
    leaf_key = np.unique(group[own] * span + np.searchsorted(xs, x[own]))
    leaf_group, leaf_x = leaf_key // span, xs[leaf_key % span]
    known, first, leaves = np.unique(leaf_group, return_index=True, return_counts=True)
    if not len(known):
        return known, known, known, known
    height = np.ceil(np.log2(leaves)).astype(np.int64)
    by_width = np.argsort(-height, kind="stable")
    base = np.zeros(len(known), np.int64)
    base[by_width] = np.concatenate([[0], np.cumsum(1 << height[by_width])[:-1]])
    at = np.searchsorted(known, group)
    some = (at < len(known)) & (known[np.minimum(at, len(known) - 1)] == group)
    lo = np.searchsorted(leaf_key, group * span + np.searchsorted(xs, x - a))
    hi = np.searchsorted(leaf_key, group * span + np.searchsorted(xs, x, "right")) - 1
    some &= lo <= hi
    at, lo, hi, own, x, y, w, group = (v[some] for v in (at, lo, hi, own, x, y, w, group))
    last = hi == first[at] + leaves[at] - 1
    lo, hi = base[at] + lo - first[at], base[at] + hi - first[at]
    end = np.where(last, base[at] + (1 << height[at]) - 1, hi)  # what lies behind the last leaf counts as spanned
    whole = (lo == base[at]) & last

    # edges in the order of the line: a rectangle enters at 2 (y - b), and has left at 2 y + 1
    edge, when = np.unique(np.concatenate([2 * (y - b), 2 * y + 1]), return_inverse=True)
    n, times = len(x), len(edge) + 1
    order = np.argsort(when, kind="stable")
    when, rect = when[order], order % n
    sign = np.where(order < n, 1, -1)

    key = hi[rect] * times + when
    sort = np.argsort(key, kind="stable")
    stands = np.cumsum((sign * own[rect])[sort])
    node_key, depth, place = key[sort], np.where(stands > 0, 0, NONE), hi[rect][sort]
    weight, x0, line = np.full(len(known), NONE), np.zeros(len(known), np.int64), np.zeros(len(known), np.int64)
    level = 0
    while True:
        done = np.flatnonzero(height == level)
        if len(done):
            _finish(done, base >> level, node_key, depth, place, times, np.where(whole[rect], sign * w[rect], 0), at[rect], when, weight, x0, line)
        live = height[at[rect]] > level
        if not live.any():
            break
        level += 1
        if not live.all():
            when, rect, sign = when[live], rect[live], sign[live]
        # a rectangle is told at the nodes where it ends; one that spans its whole tree only where its own leaf is
        right, left = hi[rect] >> level, lo[rect] >> level
        two = (left != right) & ~whole[rect]
        told = np.concatenate([np.flatnonzero(own[rect] | ~whole[rect]), np.flatnonzero(two)])
        node = np.concatenate([right[own[rect] | ~whole[rect]], left[two]])
        key = node * times + when[told]
        sort = np.argsort(key, kind="stable")
        key, node, told = key[sort], node[sort], told[sort]
        r, s = rect[told], sign[told] * w[rect[told]]
        half = 1 << (level - 1)
        start = node << level
        in0 = (lo[r] <= start) & (end[r] >= start + half - 1)
        in1 = (lo[r] <= start + half) & (end[r] >= start + 2 * half - 1)
        # both edges of a rectangle are told at the same nodes, so sums are zero again where a node ends
        both = []
        for child, inside in ((0, in0 & ~in1), (1, in1 & ~in0)):
            k = np.searchsorted(node_key, key + (node + child) * times, "right") - 1
            here = (k >= 0) & (node_key[k] // times == 2 * node + child)
            both.append((np.where(here, depth[k], NONE) + np.cumsum(np.where(inside, s, 0)), place[k]))
        (d0, p0), (d1, p1) = both
        node_key, depth, place = key, np.maximum(d0, d1), np.where(d0 >= d1, p0, p1)
        depth[depth < NONE // 2] = NONE
    x0 = leaf_x[x0 - base + first]
    # the line may stand below the lowest covered point: up to it
    inside = (x >= x0[at]) & (x <= x0[at] + a) & (y >= edge[line[at]] // 2) & (y <= edge[line[at]] // 2 + b)
    y0 = np.full(len(known), np.iinfo(np.int64).max)
    np.minimum.at(y0, at[inside], y[inside])
    return known, weight, x0, y0


def range_sums(group: np.ndarray, x: np.ndarray, y: np.ndarray, weights: list[np.ndarray], ask: np.ndarray, x0: np.ndarray, y0: np.ndarray, a: int, b: int) -> list[np.ndarray]:
    """Of each box (group ``ask``, low corner x0, y0) the sum of each of weights over the points of its group in it.

    Points stand in the order of (group, x), where a box has a range. Bit by bit of the places of y, from the highest,
    they are dealt into those without and with the bit, in their order, so a range stays one on either side, and the
    running sums of those without give what lies below a bound that has the bit. So n points and m boxes cost
    O((n + m) log n), in array operations.
    """
    sums = [np.zeros(len(ask), np.int64) for _ in weights]
    if not len(x) or not len(ask):
        return sums
    xs, ys = np.unique(x), np.unique(y)
    span = len(xs) + 1
    at = group * span + np.searchsorted(xs, x)
    order = np.argsort(at, kind="stable")
    at, place, weights = at[order], np.searchsorted(ys, y)[order], [w[order].astype(np.int64) for w in weights]
    low = np.searchsorted(at, ask * span + np.searchsorted(xs, x0))
    high = np.searchsorted(at, ask * span + np.searchsorted(xs, x0 + a, "right"))
    # what lies below the high edge or on it, less what lies below the low edge
    bounds = [(np.searchsorted(ys, y0 + b, "right"), 1), (np.searchsorted(ys, y0), -1)]
    ranges = [(low, high), (low, high)]
    for bit in range(len(ys).bit_length() - 1, -1, -1):
        has = (place >> bit & 1).astype(bool)
        before = np.concatenate([[0], np.cumsum(~has)])
        totals = [np.concatenate([[0], np.cumsum(w[~has])]) for w in weights]
        for k, ((bound, sign), (l, h)) in enumerate(zip(bounds, ranges, strict=True)):  # noqa: E741
            l0, h0 = before[l], before[h]
            above = (bound >> bit & 1).astype(bool)
            for s, t in zip(sums, totals, strict=True):
                s += np.where(above, sign * (t[h0] - t[l0]), 0)
            ranges[k] = np.where(above, before[-1] + l - l0, l0), np.where(above, before[-1] + h - h0, h0)
        order = np.argsort(has, kind="stable")
        place, weights = place[order], [w[order] for w in weights]
    return sums


def _finish(done, roots, node_key, depth, place, times, spans, at, when, weight, x0, line) -> None:
    """The best box of the groups whose tree ends here: what spans the whole tree is added, by the line's place."""
    node = node_key // times
    owner = np.full(max(int(node.max()), int(roots[done].max())) + 1, -1)
    owner[roots[done]] = done
    mine = owner[node]
    pick = np.flatnonzero(mine >= 0)
    mine, at_line, d, p = mine[pick], node_key[pick] % times, depth[pick], place[pick]
    used = np.flatnonzero(spans)
    # running sums of each group's spanning rectangles, and the lines at which they change, beside those of the root
    where_ = at[used] * times + when[used]
    by = np.argsort(where_, kind="stable")
    steps, total = where_[by], np.concatenate([[0], np.cumsum(spans[used][by])])
    ask = mine * times + at_line
    deep = d + total[np.searchsorted(steps, ask, "right")]
    # a spanning rectangle may enter while the root doesn't change
    more = steps[np.isin(at[used], done)[by]]
    sort = np.argsort(ask, kind="stable")
    asked = ask[sort]
    k = np.searchsorted(asked, more, "right") - 1
    fits = (k >= 0) & (asked[k] // times == more // times) if len(asked) else np.zeros(len(more), bool)
    k = sort[k[fits]]
    more = more[fits]
    all_group = np.concatenate([mine, more // times])
    all_line = np.concatenate([at_line, more % times])
    all_depth = np.concatenate([deep, d[k] + total[np.searchsorted(steps, more, "right")]])
    all_place = np.concatenate([p, p[k]])
    best = np.lexsort((all_line, all_place, -all_depth, all_group))
    g = all_group[best]
    head = best[np.concatenate([[True], g[1:] != g[:-1]])] if len(g) else best
    weight[all_group[head]], x0[all_group[head]], line[all_group[head]] = all_depth[head], all_place[head], all_line[head]
