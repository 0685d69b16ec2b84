import pytest

from focalrules.plans.request import Request, parse
from focalrules.sources.relations import Relation

REL = Relation("r", None, ["a", "b"], {"a": ["x", "y"], "b": ["1"]}, 4)


def test_text_form():
    name, req = parse("mine rules from r within a in ('x', 'it''s') and b in ('1') over a, b having support 0.1 confidence 52.5%")
    assert name == "r" and req == Request({"a": ("x", "it's"), "b": ("1",)}, ("a", "b"), 1000, 5250)


@pytest.mark.parametrize("text", ["MINE RULES FROM", "MINE RULES FROM r HAVING SUPPORT 0.1", "MINE RULES FROM r WITHIN a IN () HAVING SUPPORT 0.1 CONFIDENCE 0.1", "MINE RULES FROM r HAVING SUPPORT 0.00001 CONFIDENCE 0.1", "MINE RULES FROM r HAVING SUPPORT 0.1 CONFIDENCE 0.1 x"])
def test_wrong_text(text):
    with pytest.raises(ValueError):
        parse(text)


@pytest.mark.parametrize("req", [Request({"c": ("x",)}), Request({"a": ("z",)}), Request({"a": ()}), Request(over=("c",)), Request(supp_bp=0), Request(conf_bp=10_001)])
def test_wrong_request(req):
    with pytest.raises(ValueError):
        req.checked(REL)


def test_defaults():
    assert Request({"a": ("y", "x", "y")}).checked(REL) == Request({"a": ("x", "y")}, ("a", "b"))
