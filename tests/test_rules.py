import pytest

from siteshard.dsl import parse
from siteshard.plans.compiler import compile_rules, dependants
from siteshard.plans.ownership import owned_by, owner_of, predicate_sql
from siteshard.rules import Hop, OwnDirect, OwnEntire, OwnPath, RuleSet, ShipAll, ShipListed, ShipLookup, ShipSql, order
from siteshard.schemes import REGIONS_TEXT, Database, scheme


def test_every_kind_of_rule_is_read():
    rules = parse(REGIONS_TEXT)
    assert rules.own["owner_of_table"] == OwnEntire("HUB") and rules.own["org_unit"] == OwnEntire() and rules.own["table_ship"] == OwnDirect("sender")
    assert rules.own["orders"] == OwnPath((Hop("customer", (("o_custkey", "c_custkey"),)), Hop("org_unit", (("c_nationkey", "unit"),))), "owner")
    assert rules.ship["org_unit"] == [ShipAll()]
    assert rules.ship["customer"] == [ShipListed("customer"), ShipLookup("customer_ship", (("c_custkey", "custkey"),))]
    assert isinstance(rules.ship["orders"][1], ShipSql) and rules.ship["orders"][1].recipient == "HUB"


@pytest.mark.parametrize(
    "text",
    ["", "scheme a", "scheme a; sites 'x'; own t by site x;", "scheme a; sites 'x'; own t by column c; own t by column d;", "scheme a; sites 'x'; ship t to all;", "scheme a; sites 'x'; own t by via u on (a = b);", "scheme a; sites 'x'; own t by %;"],
)
def test_wrong_texts_are_rejected(text):
    with pytest.raises(ValueError):
        parse(text)


def test_cycles_and_unknown_tables_are_rejected():
    path = lambda t: OwnPath((Hop(t, (("a", "b"),)),), "owner")
    with pytest.raises(ValueError, match="read each other"):
        RuleSet("x", ("s",), None, {}, {"a": path("b"), "b": path("a")}).check()
    with pytest.raises(ValueError, match="no rule owns"):
        RuleSet("x", ("s",), None, {}, {"a": path("b")}).check()
    assert order(scheme("regions")).index("org_unit") < order(scheme("regions")).index("lineitem")


def test_program(spark):
    program = compile_rules(scheme("regions"))
    assert ("lineitem", "extraction branch", 1) in program.manifest()
    assert dependants(scheme("regions"), "customer_ship") == ["customer", "events", "lineitem", "orders"]
    assert {r.guard for r in program.routines if r.tab == "org_unit"} == {"frozen"}
    assert predicate_sql(scheme("regions"), "customer") == "exists (select 1 from org_unit h0 where customer.c_nationkey = h0.unit and h0.owner = :site)"


def tables(spark, **schemas):
    return {n: spark.createDataFrame(data, schema) for n, (schema, data) in schemas.items()}


def test_null_dangling_and_double_owners(spark):
    db = Database(spark, "/none", tables(spark, org_unit=("unit int, owner string", [(1, "A"), (2, "A"), (2, "B"), (3, None)]), customer=("c_custkey long, c_nationkey int, extra map<string,int>, more array<float>", [(1, 1, {"x": 1}, [1.0]), (2, 2, None, None), (3, 3, {}, []), (4, None, None, None), (5, 9, None, None)])))
    rules = RuleSet("x", ("A", "B"), None, {"customer": ("c_custkey",)}, {"customer": OwnPath((Hop("org_unit", (("c_nationkey", "unit"),)),), "owner"), "org_unit": OwnEntire("A")})
    found = {r["c_custkey"]: r["owner"] for r in owner_of(db, rules, "customer").collect()}
    assert found == {1: "A", 2: None, 3: None, 4: None, 5: None}
    assert [r["c_custkey"] for r in owned_by(db, rules, "customer", "A").collect()] == [1]
    assert owner_of(db, rules, "customer", db["customer"].where("false")).count() == 0
