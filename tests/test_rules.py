import pytest

from verigraph.model import Literal, from_cfd, from_egd, parse_literal, parse_rule
from verigraph.operators.chase import half, precedence
from verigraph.rules import RULES, pick


def test_literals():
    assert parse_literal('x.a = "b"') == Literal("x", "a", "=", None, None, "b")
    assert parse_literal("x.id != y.id").kind == "id"
    for bad in ("x.id = \"3\"", "x.a ~ y.b", "x.id = y.b"):
        with pytest.raises(ValueError):
            parse_literal(bad)


def test_unknown_variable():
    with pytest.raises(ValueError):
        parse_rule("R: (x:a) | -> y.b = \"1\"")


def test_kinds():
    assert RULES["C01"].kind == "value"
    assert RULES["C04"].kind == "key"
    assert RULES["C06"].kind == "forbidding"


@pytest.mark.parametrize("name", ["C02", "C04", "C07", "C08", "C09", "C10", "C12", "D01", "P02"])
def test_symmetric_keys_have_mirrors(name):
    m = RULES[name].mirror()
    assert m and all(m[m[v]] == v for v in m)
    one, shared = half(RULES[name], m)
    assert len(one.pattern.nodes) <= len(RULES[name].pattern.nodes) and shared


def test_precedence_follows_what_rules_write():
    after = precedence(pick("C07", "C08", "C04", "C14"))
    assert "C08" in after["C07"] and "C04" in after["C08"] and "C07" not in after["C14"]


def test_relational_encodings():
    assert from_cfd("order", {"status": "F"}, "closed", "true").kind == "value"
    assert from_egd("e", {"t": "part", "u": "part"}, [("t.no", "u.no")], ("t.type", "u.type")).premise[0].y == "u"
