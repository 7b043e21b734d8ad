import pytest

from pathmatch.model import LatencyModel, Pattern, PatternEdge, drawing, parse_pattern


def test_text_form():
    p = parse_pattern("(a:N0)-[1..2]-(b:N1), (b)-[3]-(c:N2)-(d:N0)")
    assert [(x.qi, x.qj, x.lower, x.upper) for x in p.edges] == [(1, 2, 1, 2), (2, 3, 1, 3), (3, 4, 1, 1)]
    assert parse_pattern(p.text()) == p
    assert parse_pattern("(a:X)").labels == {1: "X"}


@pytest.mark.parametrize("bad", ["(a:N0)-", "(a:N0)(b:N1)", "(a)-(b:N1)", "a-b", "(a:N0)-[0..2]-(b:N1)", "(a:N0)-[3..2]-(b:N1)", "(a:N0)-(a)", "(a:N0)-(b:N1), (b)-(a)"])
def test_bad_text(bad):
    with pytest.raises(ValueError):
        parse_pattern(bad)


def test_invalid_patterns():
    with pytest.raises(ValueError):
        PatternEdge(1, 1, 1)
    with pytest.raises(ValueError):
        Pattern({1: None})
    with pytest.raises(ValueError):
        Pattern({1: "A"}, (PatternEdge(1, 1, 2),))
    with pytest.raises(ValueError):
        Pattern({1: "A", 2: "B"}).check()


def test_components_follow_the_edges_given():
    p = Pattern.of("ABCDEFG", [(1, 2), (2, 3), (4, 5), (5, 6), (4, 7), (3, 4)])
    assert p.components(p.edges[:5]) == [{1, 2, 3}, {4, 5, 6, 7}]
    assert len(p.components()) == 1


def test_drawing_order_and_latency():
    p = Pattern.of("AB", [(1, 2, 1, 3)])
    assert [a.kind for a in drawing(p)] == ["vertex", "vertex", "edge", "run"]
    m = LatencyModel(move=0.5, select=0.5, drag=0.4, edge=2.0)
    assert m.t_lat() == pytest.approx(1.4)
