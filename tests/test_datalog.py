import pytest

from netrecur.plans.datalog import DatalogError, Engine, library, parse, rewrite
from netrecur.plans.datalog import engine as engine_module
from netrecur.plans.datalog.analyze import check_safety, stratify
from netrecur.plans.datalog.parser import Atom
from netrecur.sources.graphs import worked_example


@pytest.fixture(scope="module")
def engine(spark):
    return Engine(spark).register("edge", worked_example(spark, "skewed"), "src").register("seed", spark.createDataFrame([(2,), (5,)], "id bigint")).register("banned", spark.createDataFrame([(2, 4)], "src bigint, id bigint"))


@pytest.mark.parametrize(("program", "options", "rows"), [
    ("#include reach ?- linked(A, B).", {}, 14),
    ("chain(@A, B) :+ pair(A, B). pair(@A, B) :- edge(A, B, _). ?- chain(A, B).", {"plan": "square"}, 14),
    ("#include routes ?- route(A, B, P, C).", {"plan": "right"}, 18),
    ("#include routes ?- route(A, B, P, C).", {"plan": "left"}, 18),
    ("#include routes ?- route(A, B, P, C).", {"plan": "square"}, 18),
    ("#include routes ?- route(A, B, P, C).", {"plan": "left", "seeds": "seed"}, 8),
    ("#include routes ?- route(A, B, P, C).", {"plan": "right", "seeds": "seed"}, 8),
    ("#include routes ?- route(5, B, P, C).", {}, 2),
])
def test_counts(engine, program, options, rows):
    assert engine.run(program, **options).count() == rows


def test_selection_and_policy(engine):
    best = engine.run("#include routes ?- route(A, B, P, C).", selection={"route": ([0, 1], 3, "min")})
    assert best.count() == 14 and best.where("A = 1 and B = 6").first().C == 3
    found = engine.run("#include routes #include permitted ?- permitted(2, 6, P, C).").collect()
    assert [(list(r.P), r.C) for r in found] == [([2, 5, 6], 3)]


@pytest.mark.parametrize("plan", ["right", "left", "square", "auto"])
def test_aggregates_select_inside_the_loop(engine, plan):
    text = "#include routes #include cheapest ?- cheapest(A, B, C, P)."
    best = engine.run(text, plan=plan)
    assert best.count() == 14 and tuple(best.where("A = 1 and B = 6").select("C", "P").first()) == (3, [1, 2, 4, 6])
    # A pair's dearer route is dropped on its way: two of the 18 routes lie behind b>e>f.
    assert engine.ledgers["route"].total("kept", 1) < 18
    assert engine.run(text.replace("cheapest(A, B, C, P).", "cheapest(2, B, C, P)."), plan=plan).count() == 4


def test_rewrites():
    program = parse("#include routes #include cheapest ?- cheapest(A, B, C, P).", library.TEXTS)
    assert rewrite.selections(program) == {"route": ([0, 1], 3, "min")}
    assert rewrite.selections(parse("#include routes #include cheapest ?- route(A, B, P, C).", library.TEXTS)) == {}
    closure = program.closures[0]
    # Restricted right recursion reads "near vertex and its hop" in two rules: joined once for both.
    plain = rewrite.opened(closure, "right", "seed")
    shared = rewrite.factored(plain)
    assert len(shared) == len(plain) + 1 and sum(any(isinstance(b, Atom) and b.name == "common_0" for b in r.body) for r in shared) == 2
    left = rewrite.opened(closure, "left", "seed")
    assert [b.name for b in left[1].body if isinstance(b, Atom)] == ["route", "hop"] and len(left) == 2
    rule = parse("p(X, Z) :- big(X, Y), other(Z, W), small(Y, Z).").rules[0]
    assert [b.name for b in rewrite.bound_first(rule, {"big": 1000, "other": 500, "small": 10}).body] == ["small", "other", "big"]
    with pytest.raises(DatalogError):
        rewrite.reorder(rule, [0, 0, 1])


def test_products_of_large_relations_are_refused(spark, monkeypatch):
    monkeypatch.setattr(engine_module, "PRODUCT_ROWS", 3)
    own = Engine(spark).register("p", spark.range(10)).register("q", spark.range(10)).register("few", spark.range(2))
    assert own.run("r(X, Y) :- p(X), few(Y). ?- r(X, Y).").count() == 20
    with pytest.raises(DatalogError):
        own.run("r(X, Y) :- p(X), q(Y). ?- r(X, Y).")


def test_refusals():
    with pytest.raises(DatalogError):
        parse("p(X) :- q(X")
    with pytest.raises(DatalogError):
        check_safety(parse("p(X, Y) :- q(X).").rules[0])
    with pytest.raises(DatalogError):
        stratify(parse("p(X) :- q(X), ~p(X)."))
    with pytest.raises(DatalogError):
        parse("#include nothing ?- p(X).")


def test_explain_warns_of_growth_and_tells_the_choice(engine):
    assert "warning" in engine.explain("far(@A, B, C) :- edge(A, B, C). far(@A, B, C) :- edge(A, M, X), far(M, B, Y), C = X + Y. ?- far(A, B, C).")
    shown = engine.explain("#include routes #include cheapest ?- cheapest(A, B, C, P).")
    assert "warning" not in shown and "right recursion (many askers" in shown and "selection: min of attribute 3" in shown and "shipped to their start" in shown
    few = Engine(engine.spark).register("edge", ring_of(engine.spark, 60), "src").register("seed", engine.spark.createDataFrame([(2,)], "id bigint"))
    shown = few.explain("#include routes #include cheapest ?- cheapest(A, B, C, P).", seeds="seed")
    assert "left recursion (few askers" in shown and "shipped to their end" in shown and "restricted to seed" in shown


def ring_of(spark, n):
    return spark.createDataFrame([(i, (i + 1) % n, 1) for i in range(n)], "src bigint, dst bigint, cost bigint")
