from hypothesis import given, settings
from hypothesis import strategies as st

from treecorr.functions.patterns import Pattern, canonical, format_pattern, grow, isomorphic, parse_pattern, pattern_from_leaves, pattern_of, seed, sub_patterns, tree_of

labels = st.sampled_from(["a", "b", "c"])
shapes = st.recursive(labels.map(lambda x: (x, ())), lambda inner: st.tuples(labels, st.lists(inner, min_size=1, max_size=3).map(tuple)), max_leaves=6)


@given(shapes)
@settings(max_examples=100, deadline=None)
def test_round_trip_and_sibling_order(tree):
    flip = lambda t: (t[0], tuple(flip(c) for c in reversed(t[1])))
    assert parse_pattern(format_pattern(tree)) == canonical(tree)
    assert isomorphic(tree, flip(tree)) and format_pattern(tree) == format_pattern(flip(tree))
    p = pattern_of(("db", (tree,)))
    assert p.tree == canonical(("db", (tree,))) and pattern_of(p.tree) == p
    for q in sub_patterns(p):
        assert q.size == p.size - 1


def test_prefix_string_of_the_examples():
    assert format_pattern(("bib", (("paper", (("title", ()),)),))) == "bib paper title -1 -1"
    assert parse_pattern("bib paper title -1 booktitle -1 -1") == ("bib", (("paper", (("booktitle", ()), ("title", ()))),))


def test_pattern_spaces():
    part = {f"db/part/{x}" for x in ("name", "brand", "type", "size")}
    two = seed(part, set())
    three = grow(two, two)
    assert (len(two), len(three), len(grow(three, two))) == (6, 4, 1)
    customer = {f"db/customer/{x}" for x in ("name", "segment", "nation/name", "nation/region/name", "order/status", "order/priority", "order/line/flag", "order/line/part/name", "order/line/part/brand", "order/line/part/type")}
    two = seed(customer, {"db/customer/order", "db/customer/order/line"})
    assert (len(two), len(grow(two, two))) == (76, 514)


def test_levels_and_groups():
    p = Pattern(("db/paper/author/name", "db/paper/author/name", "db/paper/title"), (1, 1))
    assert pattern_of(p.tree) == p and p.group_levels() == [1, 1, 1] and p.level(0, 2) == 1
    codes = [[0, 1, 100, 1], [0, 1, 101, 1], [0, 1, 3]]
    assert pattern_from_leaves(codes, p.paths) == p
    assert tree_of([(c, q.split("/")) for c, q in zip(codes, p.paths, strict=True)]) == p.tree
