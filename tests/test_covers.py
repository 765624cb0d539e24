import random

from depkeeper.covers import Covers, CoverTree, bits, children, implies, is_generalisation, is_trivial, negative_from_positive, parents, positive_from_agree_sets, positive_from_negative

F, L, Z, C = range(4)


def fd(text):
    lhs, rhs = text.split(">")
    return sum(1 << "flzc".index(x) for x in lhs), "flzc".index(rhs)


def fds(text):
    return {fd(x) for x in text.split()}


START = fds("l>f z>f z>c fc>z lc>z")


def test_inversion_of_the_worked_example():
    neg = negative_from_positive(4, START)
    assert set(neg) == fds("fzc>l fl>z fl>c c>f c>z")
    assert set(positive_from_negative(4, neg)) == START


def test_relations_between_dependencies():
    assert is_generalisation(fd("f>z"), fd("fc>z")) and not is_generalisation(fd("fc>z"), fd("fc>z"))
    assert is_trivial((0b11, 0)) and not is_trivial((0b10, 0))
    assert sorted(children(0b01, 3)) == [0b011, 0b101] and sorted(parents(0b101)) == [0b001, 0b100]
    cover = CoverTree(START)
    assert implies(cover, fd("zl>c")) and not implies(cover, fd("f>c")) and implies(cover, (0b11, 0))


def test_tree_against_a_set():
    r = random.Random(2)
    tree, plain = CoverTree(), set()
    for _ in range(3000):
        x = (r.getrandbits(7), r.randrange(3))
        if r.random() < 0.6:
            assert tree.add(*x) == (x not in plain)
            plain.add(x)
        else:
            assert tree.remove(*x) == (x in plain)
            plain.discard(x)
        q, a = r.getrandbits(7), r.randrange(3)
        assert sorted(tree.subsets(q, a)) == sorted(s for s, b in plain if b == a and s & q == s)
        assert sorted(tree.supersets(q, a)) == sorted(s for s, b in plain if b == a and s & q == q)
        assert tree.has_subset(q, a) == any(b == a and s & q == s for s, b in plain)
    assert set(tree) == plain and len(tree) == len(plain)
    for k in range(8):
        assert {(s, b) for s, m in tree.level(k).items() for b in bits(m)} == {(s, b) for s, b in plain if s.bit_count() == k}


def test_wide_masks():
    m = 70
    neg = negative_from_positive(m, [(1 << 69, 0), (0b110, 5)])
    assert set(positive_from_negative(m, neg)) == {(1 << 69, 0), (0b110, 5)}


def test_empty_left_side_leaves_no_failure():
    neg = negative_from_positive(3, [(0, 1)])
    assert {r for _, r in neg} == {0, 2} and (0, 1) in positive_from_negative(3, neg)


def test_agree_sets_give_the_minimal_dependencies():
    rows = [("Max", 1, 5), ("Max", 2, 5), ("Ann", 1, 6)]
    agree = [sum((a[i] == b[i]) << i for i in range(3)) for k, a in enumerate(rows) for b in rows[:k]]
    assert set(positive_from_agree_sets(3, agree)) == {(0b001, 2), (0b100, 0)}


def test_covers_follow_one_another():
    c = Covers(4, START)
    c.fails(*fd("l>f"))
    c.fails(*fd("fc>z"))
    assert set(c.pos) == fds("z>f z>c lc>f lc>z") and set(c.neg) == fds("fzc>l fl>z fl>c fc>z l>f c>f")
    for x in ("f>c", "fl>z"):
        c.holds(*fd(x))
    assert set(c.pos) == fds("z>f z>c f>c fl>z lc>f lc>z") and set(c.neg) == fds("fzc>l fc>z l>f l>z l>c c>f")
