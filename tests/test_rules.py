"""Worked examples on five companies, rule syntax, counting strategies against naive SQL."""

import duckdb
import pytest

from rulediv.plans import evaluate, naive_sql
from rulediv.plans.rules import cmp, const, denial, fd, matching, parse, rule

# Fixed values of the worked example: tid, cid, name, code, capital, established, revised; None where unknown.
COMPANY = [(1, "c1", "Huawei", "U1", 100, 2010, 2012), (2, "c2", "Baidu", "U2", 200, 2018, 2020), (3, "c2", "Baidu Inc", "U2", 200, 2018, None), (4, "c4", "Tencent", "U4", 300, 2020, 2021), (5, "c5", "Ali", None, 400, 2016, 2015)]
SCHEMA = "tid long, cid string, cname string, uscc string, reg_cap int, est int, rev int"


@pytest.fixture(scope="module")
def company(spark):
    return evaluate.Relations({"company": spark.createDataFrame(COMPANY, SCHEMA)})


@pytest.fixture(scope="module")
def duck(company):
    con = duckdb.connect()
    con.register("company", company["company"].toPandas())
    return con


RULES = [
    fd("company", ["uscc"], "cid"),
    parse("company(t), company(s): t.est > 2015 & s.est > 2015 & t.uscc = s.uscc -> t.cid = s.cid"),
    parse("company(t): t.est > 2000 -> t.est <= t.rev"),
    parse("company(t), company(s): t.reg_cap < s.reg_cap -> t.cname <> s.cname"),
    parse("company(t), company(s): t.cid = s.cid & t.cname <> s.cname -> t.est = s.est"),
    parse("company(t), company(s): t.uscc <> s.uscc & t.cid <> s.cid -> t.est <> s.est"),
    parse("company(t), company(s): t.cid = s.cid & t.reg_cap <= s.reg_cap & t.est <= s.est -> t.rev >= s.rev"),
    parse("company(t), company(s): t.cid = s.cid & s.rev > 2000 -> t.rev > 2000"),
    parse("company(t), company(s), company(u): t.cid = u.cid & u.uscc = s.uscc -> t.cid = s.cid"),
    parse("company(t), company(s): t.est = s.rev -> t.cid = s.cid"),
]


@pytest.mark.parametrize("r", RULES, ids=[r.to_text() for r in RULES])
@pytest.mark.parametrize("distinct", [False, True])
def test_counts_equal_definition(company, duck, r, distinct):
    got = tuple(evaluate.stats(company, r, distinct).first())[1:]
    want = duck.execute(naive_sql.stats(r, distinct, {"company": "tid"}).replace("SELECT tid AS tid, *", "SELECT *")).fetchone()[1:]
    assert got == (int(want[0]), int(want[1]), int(want[2]), want[3])


def test_unary_support_is_squared_and_unknown_confidence_is_null(company):
    row = evaluate.stats(company, RULES[2]).first()
    assert (row.spset_x, row.spset_rule, row.supp, row.conf) == (5, 3, 9, 0.6)
    assert evaluate.stats(company, parse("company(t): t.est > 3000 -> t.rev > 0")).first().conf is None


def test_syntax_round_trip():
    for r in RULES:
        assert parse(r.to_text()) == r
    with pytest.raises(ValueError):
        parse("company(t): q.a = 1 -> t.b = 2")


def test_special_forms():
    d = denial({"t": "r", "s": "r"}, [cmp("t", "a", "=", "s", "a"), cmp("t", "b", "<", "s", "b")])
    assert [str(x.head) for x in d] == ["t.a <> s.a", "t.b >= s.b"]
    m = matching("r", "q", [("a", "b")], [("near", "n", "n")], ("id", "id"))
    assert m.body[1].is_model and m.relations == {"t": "r", "s": "q"}
    a, b = fd("r", ["x"], "y"), fd("r", ["x", "z"], "y")
    assert a.less_restrictive(b, strict=True) and not b.less_restrictive(a)
    assert rule("r", [const("t", "a", ">", 3)], const("t", "b", "=", "x")).pivots == ("t",)


def test_covers_ignore_variables():
    r = parse("company(t), company(s): t.est > 2015 & s.est > 2015 & t.uscc = s.uscc -> t.cid = s.cid")
    assert r.attribute_cover == {"company.est", "company.uscc", "company.cid"} and len(r.predicate_cover) == 3


def test_strategies():
    assert [evaluate.strategy_of(r) for r in RULES] == ["groupcount", "groupcount", "unary", "nested", "incl_excl", "incl_excl", "blockjoin", "exists", "distinct", "groupcount"]
