"""Task-local searches below one first item. Pure functions on numpy lists; Spark deals the classes.

A class is a list of members (item, support, form, list); items are ranks in the branch order."""

from __future__ import annotations

from collections import Counter

import numpy as np

from vertimine.functions.lists import DIFFS, TIDS, Groups, extend, form_for


def _child(x, y, layout, level, size=len):
    if layout != "adaptive":
        return extend(x, y, form_for(layout, level, x[1]), size)
    got = extend(x, y, DIFFS, size)  # the support tells which form is smaller; only then is the other made
    if got[1] == DIFFS and form_for(layout, level, x[1], got[0]) == TIDS:
        return extend(x, y, TIDS, size)
    return got


def _joint(members, size):
    """Supports of pairs without their lists, so that lists are made only of the frequent ones; of small classes of groups."""
    groups = getattr(size, "__self__", None)
    return groups.supports(members) if isinstance(groups, Groups) else None


def grow_frequent(prefix: tuple, p_support: int, members: list, need: int, layout: str, max_k: int | None, emit, count: Counter, size=len) -> None:
    """Every frequent itemset that starts with ``prefix`` and holds a member."""
    stack = [(prefix, p_support, members)]
    held = len(members)
    while stack:
        prefix, p_support, members = stack.pop()
        count["peak_lists"] = max(count["peak_lists"], held)
        members = sorted(members, key=lambda m: m[0])
        length = [size(m[3]) for m in members]
        joint = _joint(members, size)
        for i, x in enumerate(members):
            emit((*prefix, x[0]), x[1], p_support)
            count["entries"] += length[i]
            if max_k and len(prefix) + 1 >= max_k:
                continue
            below = []
            sure = joint and joint(i)
            for j, y in enumerate(members[i + 1:], i + 1):
                count["intersections"] += 1
                count["touched"] += length[i] + length[j]
                if sure and sure[j - i - 1] < need:
                    continue
                support, form, lst = _child(x, y, layout, len(prefix) + 2, size)
                if support >= need:
                    below.append((y[0], support, form, lst))
            if below:
                stack.append(((*prefix, x[0]), x[1], below))
                held += len(below)
        count["peak_lists"] = max(count["peak_lists"], held)
        held -= len(members)


def grow_closed(prefix: tuple, members: list, tids_of_prefix: tuple[int, int], need: int, layout: str, emit, count: Counter, groups: Groups) -> None:
    """Candidates for closed itemsets below a prefix, each with support and signature; the global step unites those of equal signature.

    One difference decides each pair: a = lost by x when y is added; b = a + support(y) - support(x)."""
    members = sorted(members, key=lambda m: (m[1], m[0]))
    length = [groups.size(m[3]) for m in members]
    joint = _joint(members, groups.size)
    gone: set[int] = set()
    for i, x in enumerate(members):
        if i in gone:
            continue
        grown = {x[0]}
        below = []
        sure = joint and joint(i)
        for j in range(i + 1, len(members)):
            if j in gone:
                continue
            y = members[j]
            count["intersections"] += 1
            count["touched"] += length[i] + length[j]
            if sure and sure[j - i - 1] < need:  # so both have baskets without the other
                continue
            support, form, lst = _child(x, y, layout, len(prefix) + 2, groups.size)
            a, b = x[1] - support, y[1] - support
            if a == 0:  # whoever has x has y: y belongs to every set with x
                grown.add(y[0])
                if b == 0:
                    gone.add(j)
                continue
            if b == 0:
                gone.add(j)
            if support >= need:
                below.append((y[0], support, form, lst))
        mine = tuple(sorted({*prefix, *grown}))
        sig = groups.sign(x[3])
        if x[2] == DIFFS:
            sig = tuple(p ^ s for p, s in zip(tids_of_prefix, sig))
        emit(mine, x[1], sig)
        if below:
            grow_closed(mine, below, sig, need, layout, emit, count, groups)


def grow_maximal(prefix: tuple, members: list, need: int, layout: str, known: list[frozenset], focus: bool, prune: bool, count: Counter, checked: frozenset | None = None, above: int = 0, size=len) -> None:
    """Adds maximal itemsets below a prefix to ``known`` (sets that hold the prefix, when focusing).

    members are in branch order; a node is left when prefix and all members to come are inside a known set.
    ``checked`` is what the caller has just looked up in vain: if every member of its class is here again, nothing that the test
    depends on has changed, and it is skipped. ``above`` lists are held by the callers."""
    taken = False
    length = [size(m[3]) for m in members]
    joint = _joint(members, size)
    count["longest_combine"] = max(count["longest_combine"], len(members))
    for i, x in enumerate(members):
        rest = frozenset(prefix) | {m[0] for m in members[i:]}
        if prune and known and rest == checked:
            count["checks_saved"] += 1
        elif prune and known:
            count["superset_checks"] += len(known)
            if any(rest <= k for k in known):
                count["branches_pruned"] += 1
                return
        below = []
        sure = joint and joint(i)
        for j, y in enumerate(members[i + 1:], i + 1):
            count["intersections"] += 1
            count["touched"] += length[i] + length[j]
            if sure and sure[j - i - 1] < need:
                continue
            support, form, lst = _child(x, y, layout, len(prefix) + 2, size)
            if support >= need:
                below.append((y[0], support, form, lst))
        taken = True
        mine = (*prefix, x[0])
        held = above + len(members) - i + len(below)  # lists of members that are done are not needed again
        count["peak_lists"] = max(count["peak_lists"], held)
        if not below:
            if not any(k.issuperset(mine) for k in known):
                known.append(frozenset(mine))
                SUPPORTS[frozenset(mine)] = x[1]
            continue
        below.sort(key=lambda m: (m[1], m[0]))
        near = [k for k in known if x[0] in k] if focus else known
        before = len(near)
        grow_maximal(mine, below, need, layout, near, focus, prune, count, rest if prune else None, above + len(members) - i, size)
        if focus:
            known.extend(near[before:])
    if not taken and not any(k.issuperset(prefix) for k in known):
        known.append(frozenset(prefix))


#: supports of the sets found in this task, cleared by the caller
SUPPORTS: dict[frozenset, int] = {}
