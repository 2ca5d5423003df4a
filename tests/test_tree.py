from driftcontrast.operators import tree
from driftcontrast.operators.tree import Element

A, B, TWO, THREE = Element("one", "a"), Element("one", "b"), Element("two"), Element("three")


def test_order_of_the_worked_example():
    nodes = tree.traverse([A, B, TWO, THREE])
    assert [n.number for n in nodes] == list(range(2, 13))
    assert [n.elements for n in nodes] == [(A,), (B,), (TWO,), (A, TWO), (B, TWO), (THREE,), (A, THREE), (B, THREE), (TWO, THREE), (A, TWO, THREE), (B, TWO, THREE)]
    assert tree.supersets(nodes, 2) == [5, 8, 11]


def test_pruned_node_takes_its_supersets():
    left = tree.traverse([A, B, TWO, THREE], keep=lambda s: s != (A,))
    assert [n.number for n in left] == [2, 3, 4, 6, 7, 9, 10, 12]


def test_three_orders_visit_the_same_sets():
    found = [{frozenset(n.elements) for n in tree.traverse([A, B, TWO, THREE], o)} for o in tree.ORDERS]
    assert found[0] == found[1] == found[2]


def test_grow_needs_every_subset():
    x, y, z = Element("f", "1"), Element("g", "1"), Element("h", "1")
    assert tree.grow([(x,), (y,)]) == [(x, y)]
    assert tree.grow([(x, y), (x, z)]) == []
    assert tree.grow([(x, y), (x, z), (y, z)]) == [(x, y, z)]
