import ast
import random
from pathlib import Path

from sealed_sql.plans import ilp
from sealed_sql.plans.designer import SecurityPolicy
from sealed_sql.plans.ilp import Choice
from sealed_sql.plans.ir import E, canonical, lit
from sealed_sql.plans.items import Item, base_items, bounds

ROOT = Path(__file__).resolve().parent.parent


def test_program_is_exact_shares_items_and_beats_space_greedy():
    rng = random.Random(4)
    for _ in range(60):
        size = {k: rng.randint(1, 9) for k in "abcde"}
        qs = []
        for _ in range(rng.randint(1, 4)):
            q = [Choice(rng.random() * 10, frozenset(k for k in "abcde" if rng.random() < 0.4)) for _ in range(4)]
            qs.append([*q, Choice(20.0, frozenset())])
        budget = rng.randint(0, 20)
        a, b, g = ilp.solve(qs, size, budget), ilp.brute_force(qs, size, budget), ilp.space_greedy(qs, size, budget)
        assert abs(a.cost - b.cost) < 1e-9 and sum(size[i] for i in a.items) <= budget and a.cost <= g.cost + 1e-9
    two = [[Choice(1.0, frozenset("a")), Choice(9.0, frozenset())]] * 2
    assert ilp.solve(two, {"a": 5}, 5).cost == 2.0 and ilp.solve(two, {"a": 5}, 5, shared=False).cost == 10.0
    assert ilp.size_of(two) == (5, 5)


def test_canonical_form_orders_commutative_operands():
    b = lambda c: E("base", (), (1, "li", c), "bigint")
    x = E("multiply", (b("l_discount"), b("l_extendedprice")), dtype="bigint")
    y = E("multiply", (b("l_extendedprice"), b("l_discount")), dtype="bigint")
    assert canonical(x) == canonical(y) and canonical(E("add", (b("l_tax"), E("base", (), (2, "ord", "o_totalprice"))))) is None
    lo, hi = bounds(E("multiply", (b("l_discount"), E("subtract", (lit(100, "bigint"), b("l_tax"))))))
    assert (lo, hi) == (-27 * 127, 127 * 100)


def test_policy_forbids_and_bounds_schemes():
    p = SecurityPolicy().forbid("c_acctbal", "ope").min_level("c_name", "rnd")
    assert not p.allows(Item("cust", "c_acctbal", "ope")) and p.allows(Item("cust", "c_acctbal", "det"))
    assert not p.allows(Item("cust", "c_name", "det", "str")) and p.allows(Item("cust", "c_name", "rnd", "str"))
    assert all(i.scheme in ("det", "rnd") for i in base_items().values())


def test_server_modules_never_see_keys():
    for name in ("server.py", "hom_sum.py"):
        tree = ast.parse((ROOT / "sealed_sql/operators" / name).read_text())
        names = {a.name for n in ast.walk(tree) if isinstance(n, (ast.Import, ast.ImportFrom)) for a in n.names} | {n.module or "" for n in ast.walk(tree) if isinstance(n, ast.ImportFrom)}
        assert not any("keys" in x or "codec" in x or "KeyRing" in x for x in names)


def test_nothing_outside_llm_imports_it():
    for p in (ROOT / "sealed_sql").rglob("*.py"):
        if "llm" not in p.parts:
            assert ".llm" not in p.read_text() and "import llm" not in p.read_text(), p
