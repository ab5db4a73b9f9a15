"""Pattern algebra: label trees, their canonical strings, sub-patterns and growth.  Plain Python; pattern sets are small."""

from __future__ import annotations

from collections.abc import Iterable, Sequence
from dataclasses import dataclass

Tree = tuple[str, tuple]  # (label, children in canonical order)


def canonical(tree: Tree) -> Tree:
    """Children ordered by label, ties by their own canonical shape."""
    return tree[0], tuple(sorted((canonical(c) for c in tree[1]), key=lambda c: (c[0], prefix_labels(c))))


def prefix_labels(tree: Tree) -> tuple[str, ...]:
    """Depth-first labels with ``-1`` for every step up."""
    out = [tree[0]]
    for c in tree[1]:
        out += [*prefix_labels(c), "-1"]
    return tuple(out)


def format_pattern(tree: Tree) -> str:
    return " ".join(prefix_labels(canonical(tree)))


def parse_pattern(text: str) -> Tree:
    stack: list[tuple[str, list]] = []
    for word in text.split():
        if word == "-1":
            label, children = stack.pop()
            stack[-1][1].append((label, tuple(children)))
        else:
            stack.append((word, []))
    while len(stack) > 1:
        label, children = stack.pop()
        stack[-1][1].append((label, tuple(children)))
    return canonical((stack[0][0], tuple(stack[0][1])))


def isomorphic(a: Tree, b: Tree) -> bool:
    return canonical(a) == canonical(b)


def tree_of(leaves: Iterable[tuple[Sequence, Sequence[str]]]) -> Tree:
    """The label tree of concrete leaves, each a (Dewey code, labels from the root)."""
    top: dict = {}
    for code, labels in leaves:
        at = top
        for c, label in zip(code, labels, strict=True):
            at = at.setdefault((c, label), {})
    build = lambda label, below: (label, tuple(build(k[1], v) for k, v in below.items()))
    ((_, label), below), *more = top.items()
    if more:
        raise ValueError("the leaves have no common root")
    return canonical(build(label, below))


def leaf_paths(tree: Tree, above: tuple[str, ...] = ()) -> list[tuple[str, ...]]:
    own = (*above, tree[0])
    return [p for c in tree[1] for p in leaf_paths(c, own)] if tree[1] else [own]


@dataclass(frozen=True)
class Pattern:
    """Root-paths in canonical leaf order, with the level where each meets the one before."""

    paths: tuple[str, ...]
    levels: tuple[int, ...]

    @property
    def size(self) -> int:
        return len(self.paths)

    @property
    def tree(self) -> Tree:
        codes, last = [], None
        for k, p in enumerate(self.paths):
            labels = p.split("/")
            shared = self.levels[k - 1] + 1 if k else 0
            code = [*(last[:shared] if last else []), *[(k, i) for i in range(shared, len(labels))]]
            if k == 0:
                code[0] = (0, 0)
            codes.append((code, labels))
            last = code
        return tree_of(codes)

    @property
    def name(self) -> str:
        return format_pattern(self.tree)

    def level(self, i: int, j: int) -> int:
        """Level where leaves i < j meet."""
        return min(self.levels[i:j])

    def group_levels(self) -> list[int]:
        """For each leaf the shallower of the levels at which it meets its neighbours."""
        return [min(self.levels[max(0, k - 1) : k + 1], default=0) for k in range(self.size)]


def pattern_of(tree: Tree) -> Pattern:
    paths: list[str] = []
    levels: list[int] = []

    def walk(t: Tree, above: tuple[str, ...], meets: int | None) -> None:
        own = (*above, t[0])
        if not t[1]:
            paths.append("/".join(own))
            if meets is not None:
                levels.append(meets)
        for k, c in enumerate(t[1]):
            walk(c, own, meets if k == 0 else len(own) - 1)

    walk(canonical(tree), (), None)
    return Pattern(tuple(paths), tuple(levels))


def pattern_from_leaves(codes: Sequence[Sequence], paths: Sequence[str]) -> Pattern:
    return pattern_of(tree_of([(c, p.split("/")) for c, p in zip(codes, paths, strict=True)]))


def without_leaf(p: Pattern, k: int) -> Pattern:
    """The pattern of all leaves but the k-th."""
    keep = [i for i in range(p.size) if i != k]
    return pattern_of(Pattern(tuple(p.paths[i] for i in keep), tuple(p.level(a, b) for a, b in zip(keep, keep[1:], strict=False))).tree)


def sub_patterns(p: Pattern) -> set[Pattern]:
    return {without_leaf(p, k) for k in range(p.size)} if p.size > 1 else set()


def seed(paths: Iterable[str], repeated: set[str]) -> set[Pattern]:
    """All pairs that can meet below the root.  ``repeated``: prefixes that occur more than once under one parent.

    Two leaves meet at a level if their labels agree down to it and part right below, or if the next label repeats there.
    """
    out = set()
    ordered = sorted(paths)
    for i, a in enumerate(ordered):
        for b in ordered[i:]:
            x, y = a.split("/"), b.split("/")
            for level in range(1, min(len(x), len(y)) - 1):
                if x[: level + 1] != y[: level + 1]:
                    break
                if x[level + 1] != y[level + 1] or "/".join(x[: level + 2]) in repeated:
                    out.add(pattern_of(Pattern((a, b), (level,)).tree))
    return out


def grow(alive: set[Pattern], pairs: set[Pattern]) -> set[Pattern]:
    """Patterns of one leaf more, all of whose parts with one leaf less are alive.  No part meets at the database root."""
    out: set[Pattern] = set()
    partners: dict[str, set[tuple[str, int]]] = {}
    for q in pairs:
        for a, b in (q.paths, q.paths[::-1]):
            partners.setdefault(a, set()).add((b, q.levels[0]))
    for p in alive:
        for k, own in enumerate(p.paths):
            for path, level in partners.get(own, ()):
                # the new leaf meets leaf k at the level; its meetings with the others follow where theirs with k lie deeper or shallower
                nodes: list[list] = []
                last: list = []
                for n, q in enumerate(p.paths):
                    shared = p.levels[n - 1] + 1 if n else 0
                    last = [*last[:shared], *[(n, i) for i in range(shared, len(q.split("/")))]]
                    nodes.append(last)
                new = [*nodes[k][: level + 1], *[("new", i) for i in range(level + 1, len(path.split("/")))]]
                joined = [(c, q.split("/")) for c, q in zip([*nodes, new], [*p.paths, path], strict=True)]
                if len({tuple(c) for c, _ in joined}) == len(joined):
                    grown = pattern_of(tree_of(joined))
                    if grown.size == p.size + 1:
                        out.add(grown)
    return {g for g in out if sub_patterns(g) <= alive | pairs}
