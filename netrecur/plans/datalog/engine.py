"""Rules to DataFrames: shared variables become join keys, constants filters, heads projections.

A recursion of one predicate runs on the loop of ``RecursivePlan``: facts and the links
they meet are placed by the variable they meet in, new facts are shipped to the vertex
that the head's ``@`` names, and the ledger counts them.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from netrecur.functions.vectors import append_link, prepend_link
from netrecur.plans.chooser import PlanChoice, choose_plan, graph_stats
from netrecur.plans.datalog import library
from netrecur.plans.datalog.analyze import check_safety, stratify, variables, warnings
from netrecur.plans.datalog.parser import PREDICATES, Agg, Atom, Builtin, Call, Closure, Const, DatalogError, Program, Rule, Var, parse
from netrecur.plans.datalog.rewrite import ORDERS, bound_first, factored, opened, selections
from netrecur.plans.fixpoint import Diverges, RecursivePlan, fixpoint, partitions_for, settled
from netrecur.plans.ledger import Ledger
from netrecur.plans.storage import loop_settings, materialize

#: A join without a shared variable is refused unless one side has at most so many rows, which are counted first.
PRODUCT_ROWS = 10_000


def _spliced(front: Column, back: Column) -> Column:
    """Two vectors that meet as one; null if any vertex would be on it twice."""
    whole = F.concat(front, F.slice(back, 2, F.size(back)))
    return F.when(F.size(F.array_distinct(whole)) == F.size(whole), whole)


FUNCTIONS = {
    "+": lambda a, b: a + b,
    "-": lambda a, b: a - b,
    "*": lambda a, b: a * b,
    "/": lambda a, b: a / b,
    "pair": lambda a, b: F.array(a, b),
    "prepend": prepend_link,
    "append": append_link,
    "splice": _spliced,
    "least": F.least,
    "greatest": F.greatest,
    "size": F.size,
    "member": lambda path, v: F.array_contains(path, v),
}
#: Functions without a value for some arguments; a binding to none derives nothing.
PARTIAL = ("splice",)
_COMPARE = {"<": Column.__lt__, ">": Column.__gt__, "<=": Column.__le__, ">=": Column.__ge__, "=": Column.__eq__, "==": Column.__eq__, "!=": Column.__ne__}
_AGGREGATE = {"min": F.min, "max": F.max, "sum": F.sum, "count": F.count, "avg": F.avg}


def _value(term) -> Column:
    if isinstance(term, Const):
        return F.lit(term.value).cast("bigint") if isinstance(term.value, int) and not isinstance(term.value, bool) else F.lit(term.value)
    if isinstance(term, Var):
        return F.col(term.name)
    if isinstance(term, Call):
        if term.name not in FUNCTIONS:
            raise DatalogError(f"no function {term.name}")
        return FUNCTIONS[term.name](*map(_value, term.args))
    raise DatalogError(f"{term} has no value")


def _matched(facts: DataFrame, atom: Atom) -> DataFrame:
    """Facts that fit an atom, with its variables as columns."""
    if len(facts.columns) != len(atom.terms):
        raise DatalogError(f"{atom.name} has {len(facts.columns)} attributes, not {len(atom.terms)}")
    named = facts.toDF(*[f"__{i}" for i in range(len(facts.columns))])
    seen: dict[str, str] = {}
    for i, term in enumerate(atom.terms):
        if isinstance(term, Var) and term.name != "_":
            if term.name in seen:
                named = named.where(F.col(seen[term.name]) == F.col(f"__{i}"))
            seen.setdefault(term.name, f"__{i}")
        elif not isinstance(term, Var):
            named = named.where(F.col(f"__{i}") == _value(term))
    return named.select(*[F.col(c).alias(v) for v, c in seen.items()])


def _bound(frame: DataFrame, name: str, term) -> DataFrame:
    frame = frame.withColumn(name, _value(term))
    return frame.where(F.col(name).isNotNull()) if isinstance(term, Call) and term.name in PARTIAL else frame


def _product(frame: DataFrame, side: DataFrame, rule: Rule) -> DataFrame:
    """All combinations, of a side that has been counted; anything larger is a mistake in the rule."""
    for many, few in ((frame, side), (side, frame)):
        if few.limit(PRODUCT_ROWS + 1).count() <= PRODUCT_ROWS:
            return many.join(F.broadcast(few))
    raise DatalogError(f"{rule.head.name}: two large relations share no variable")


def compile_rule(rule: Rule, facts: dict[str, DataFrame], swap: dict[int, DataFrame] | None = None) -> DataFrame:
    """Head facts that a rule derives; ``swap`` replaces the facts of body literals by position."""
    frame: DataFrame | None = None
    pending = []
    for i, literal in enumerate(rule.body):
        if isinstance(literal, Builtin):
            pending.append(literal)
            continue
        if literal.name in PREDICATES:
            test = Call(literal.name, literal.terms)
            pending.append(Builtin("==", test, Const(not literal.negated)))
            continue
        if literal.name not in facts:
            raise DatalogError(f"unknown relation {literal.name}")
        side = _matched((swap or {}).get(i, facts[literal.name]), literal)
        if literal.negated:
            pending.append((literal, side))
        elif frame is None:
            frame = side
        else:
            shared = [c for c in side.columns if c in frame.columns]
            frame = frame.join(side, shared) if shared else _product(frame, side, rule)
    if frame is None:
        raise DatalogError(f"{rule.head.name} has no positive atom")
    progress = True
    while pending and progress:
        progress = False
        for literal in list(pending):
            have = set(frame.columns)
            if isinstance(literal, tuple):
                atom, side = literal
                shared = [c for c in side.columns if c in have]
                if {v for t in atom.terms for v in variables(t) if not v.startswith("_")} <= have:
                    frame = frame.join(side.select(*shared).distinct(), shared, "left_anti")
                    pending.remove(literal)
                    progress = True
                continue
            left, right = variables(literal.left) <= have, variables(literal.right) <= have
            if left and right:
                frame = frame.where(_COMPARE[literal.op](_value(literal.left), _value(literal.right)))
            elif literal.op == "=" and right and isinstance(literal.left, Var):
                frame = _bound(frame, literal.left.name, literal.right)
            elif literal.op == "=" and left and isinstance(literal.right, Var):
                frame = _bound(frame, literal.right.name, literal.left)
            else:
                continue
            pending.remove(literal)
            progress = True
    return _headed(frame, rule.head)


def _headed(frame: DataFrame, head: Atom) -> DataFrame:
    """The head's attributes c0, c1, ... of every match, or of every group where the head has aggregates."""
    names, keys, found = [], [], []
    for term in head.terms:
        at = len(names)
        names.append(f"c{at}")
        if not isinstance(term, Agg):
            keys.append(_value(term).alias(f"c{at}"))
        elif not term.carried:
            found.append((_AGGREGATE[term.op](_value(term.var)).alias(f"c{at}"), None))
        else:
            names += [f"c{at + 1 + i}" for i in range(len(term.carried))]
            value = _value(term.var)
            carried = [_value(t) for t in term.carried]
            # Draws go to the shorter vectors, then to the lesser ones.
            kinds = frame.select(*[c.alias(f"x{i}") for i, c in enumerate(carried)]).dtypes
            sizes = [F.size(c).alias(f"s{i}") for i, (c, (_, kind)) in enumerate(zip(carried, kinds, strict=True)) if kind.startswith("array")]
            order = F.struct((value if term.op == "min" else -value).alias("rank"), *sizes, value.alias(f"c{at}"), *[c.alias(f"c{at + 1 + i}") for i, c in enumerate(carried)])
            found.append((F.min(order).alias(f"g{at}"), [f"g{at}.c{at + i}" for i in range(1 + len(carried))]))
    if not found:
        return frame.select(*keys)
    grouped = frame.groupBy(*keys).agg(*[a for a, _ in found])
    taken = [F.col(c) for _, parts in found if parts for c in parts]
    return grouped.select(*[c for c in grouped.columns if not c.startswith("g")], *taken).select(*names)


class Engine:
    """Relations by name, programs as text."""

    def __init__(self, spark: SparkSession):
        self.spark, self.facts, self.location = spark, {}, {}
        #: Of the last run: how each closure was evaluated, and what each recursion shipped.
        self.choices: dict[str, PlanChoice] = {}
        self.ledgers: dict[str, Ledger] = {}

    def register(self, name: str, frame: DataFrame, location: str | None = None) -> Engine:
        self.facts[name], self.location[name] = frame, location
        return self

    def program(self, text: str) -> Program:
        program = parse(text, library.TEXTS)
        for rule in program.rules:
            check_safety(rule)
        return program

    @staticmethod
    def _outline(program: Program) -> Program:
        """The program with its closures as rules of right recursion."""
        return Program(program.rules + [r for c in program.closures for r in opened(c, "right")], [], program.query)

    def explain(self, text: str, plan: str = "auto", seeds: str | None = None) -> str:
        """Groups in order of evaluation, how each recursion runs and ships, and warnings."""
        program = self.program(text)
        outline, chosen = self._outline(program), selections(program)
        closures = {c.head.name: c for c in program.closures}
        facts, lines = dict(self.facts), []
        for group in stratify(outline):
            rules = [r for r in outline.rules if r.head.name in group]
            if group[0] in closures:
                choice = self._choose(closures[group[0]], facts, plan, seeds)
                meet = "the last vertex of the known part" if choice.recursion == "left" else "the first vertex of the known part"
                lines.append(f"loop {group[0]}: {choice.recursion} recursion ({choice.reason}); parts meet at {meet}, new facts are shipped to their {'end' if choice.recursion == 'left' else 'start'}")
                if seeds:
                    lines.append(f"  restricted to {seeds}" + ("" if choice.recursion == "left" else " and what it reaches"))
                if group[0] in chosen:
                    lines.append(f"  selection: {chosen[group[0]][2]} of attribute {chosen[group[0]][1]} per pair")
                continue
            recursive = any(isinstance(b, Atom) and b.name in group for r in rules for b in r.body)
            lines.append(("loop " if recursive else "once ") + ", ".join(group))
            if not recursive and all(isinstance(b, Builtin) or b.name in facts or b.name in PREDICATES for r in rules for b in r.body):
                facts[group[0]] = self._union([compile_rule(r, facts) for r in rules])
        return "\n".join([*lines, *(f"warning: {w}" for w in warnings(outline) if w.split(":")[0] not in closures)])

    def run(self, text: str, selection: dict[str, tuple[list[int], int, str]] | str = "auto", plan: str = "auto", seeds: str | None = None, max_rounds: int = 1000) -> DataFrame:
        """Answer of the program's query, its variables as columns.

        ``plan`` is the evaluation order of closures: right, left, square, or auto, which
        compares the messages that each is expected to take.  ``seeds`` names a relation
        (id) of the starting vertices that are asked for; a constant as first term of a
        query does the same.  ``selection`` names, for a recursive predicate, the
        attributes that identify a group, the one that is compared, and min or max: facts
        that cannot win their group are dropped while the recursion runs; auto derives it
        from the aggregates that read the closure.
        """
        program = self.program(text)
        if program.query is None:
            raise DatalogError("the program asks nothing")
        chosen = selections(program) if selection == "auto" else dict(selection or {})
        facts, closures, outline = dict(self.facts), {c.head.name: c for c in program.closures}, self._outline(program)
        if seeds is None and self._asked(program) is not None:
            seeds = "__asked"
            facts[seeds] = self.spark.createDataFrame([(self._asked(program),)], "id bigint")
        self.choices, self.ledgers = {}, {}
        for group in stratify(outline):
            if len(group) == 1 and group[0] in closures:
                self._close(closures[group[0]], facts, plan, seeds, chosen, max_rounds)
            else:
                self._evaluate(outline, group, facts, chosen, max_rounds)
        return _matched(facts[program.query.name], program.query).distinct()

    @staticmethod
    def _asked(program: Program):
        """The constant start that a query asks a closure, or a rule that only reads a closure by its start, for."""
        query, closures = program.query, {c.head.name for c in program.closures}
        first = query.terms[0] if query.terms else None
        if not isinstance(first, Const) or len(closures) != 1:
            return None
        if query.name in closures:
            return first.value
        rules = [r for r in program.rules if r.head.name == query.name]
        passes = rules and all(isinstance(r.head.terms[0], Var) and all(isinstance(b, Atom) and not b.negated and b.name in closures and isinstance(b.terms[0], Var) and b.terms[0].name == r.head.terms[0].name for b in r.body) for r in rules)
        return first.value if passes else None

    def _choose(self, closure: Closure, facts: dict, plan: str, seeds: str | None) -> PlanChoice:
        if plan in ORDERS:
            return PlanChoice(plan, "source" if seeds else None, False, 0.0, "as asked")
        if plan != "auto":
            raise DatalogError(f"no plan {plan}")
        part = facts[closure.part.name]
        edges = part.select(F.col(part.columns[0]).alias("src"), F.col(part.columns[1]).alias("dst"))
        stats = graph_stats(edges)
        return choose_plan(stats, facts[seeds].select(facts[seeds].columns[0]).distinct().count() if seeds else stats.vertices)

    def _close(self, closure: Closure, facts: dict, plan: str, seeds: str | None, selection: dict, max_rounds: int) -> None:
        name = closure.head.name
        choice = self.choices[name] = self._choose(closure, facts, plan, seeds)
        opening = Program(factored(opened(closure, choice.recursion, seeds)))
        for group in stratify(opening):
            self._evaluate(opening, group, facts, selection, max_rounds)
        if seeds:
            wanted = facts[seeds].select(F.col(facts[seeds].columns[0]).alias("__id")).distinct()
            facts[name] = facts[name].join(wanted, F.col("c0") == F.col("__id"), "left_semi")

    @staticmethod
    def _union(frames: list[DataFrame]) -> DataFrame:
        out = frames[0]
        for f in frames[1:]:
            out = out.unionByName(f)
        return out

    def _sized(self, rule: Rule, facts: dict) -> Rule:
        """The rule with its literals in the order in which they bind each other, small relations first."""
        atoms = {b.name for b in rule.body if isinstance(b, Atom) and not b.negated and b.name in facts}
        return bound_first(rule, {n: facts[n].count() for n in atoms}) if len(atoms) > 1 else rule

    def _evaluate(self, program: Program, group: list[str], facts: dict, selection: dict, max_rounds: int) -> None:
        rules = [r for r in program.rules if r.head.name in group]
        recursive = [r for r in rules if any(isinstance(b, Atom) and b.name in group for b in r.body)]
        first = {n: [compile_rule(self._sized(r, facts), facts) for r in rules if r.head.name == n and r not in recursive] for n in group}
        if not recursive:
            for n in group:
                facts[n] = materialize(self._union(first[n]).distinct())
            return
        if any(not first[n] for n in group) and len(group) == 1:
            raise DatalogError(f"{group[0]} has no rule to start from")
        if len(group) == 1:
            facts[group[0]] = self._loop(group[0], recursive, self._union(first[group[0]]).distinct(), facts, selection.get(group[0]), max_rounds)
            return
        self._together(group, rules, recursive, first, facts, selection, max_rounds)

    def _loop(self, name: str, recursive: list[Rule], base: DataFrame, facts: dict, rule: tuple | None, max_rounds: int) -> DataFrame:
        """One recursive predicate on the placed loop; its links are shipped once, its facts every round."""
        base = materialize(base)
        rows = base.count()
        located = [i for i, t in enumerate(recursive[0].head.terms) if isinstance(t, Var) and t.located]
        location, p = f"c{located[0] if located else 0}", partitions_for(base, rows)
        placed = dict(facts)
        with loop_settings(self.spark, p):
            for r in recursive:
                own = {t.name for b in r.body if isinstance(b, Atom) and b.name == name for t in b.terms if isinstance(t, Var)}
                for b in r.body:
                    if isinstance(b, Atom) and b.name != name and not b.negated and b.name in facts and placed[b.name] is facts[b.name]:
                        shared = [i for i, t in enumerate(b.terms) if isinstance(t, Var) and t.name in own and t.name != "_"]
                        if len(shared) == 1:
                            placed[b.name] = settled(facts[b.name].repartition(p, facts[b.name].columns[shared[0]]))[0]

        def step(delta: DataFrame, state: DataFrame) -> DataFrame:
            found = []
            for r in recursive:
                places = [i for i, b in enumerate(r.body) if isinstance(b, Atom) and b.name == name]
                for n, i in enumerate(places):
                    # Of pairs of facts those of two new ones are made once.
                    old = state.join(delta, state.columns, "left_anti") if n else None
                    found.append(compile_rule(r, placed | {name: state}, {**dict.fromkeys(places[:n], old), i: delta}))
            return self._union(found)

        keys, rank, cost = base.columns, None, None
        if rule is not None:
            keys, at, op = [f"c{k}" for k in rule[0]], rule[1], rule[2]
            cost = F.col(f"c{at}") if op == "min" else -F.col(f"c{at}")
            vectors = [c for c, t in base.dtypes if t.startswith("array")]
            rank = [cost, *[F.size(c) for c in vectors], *[F.col(c) for c in vectors]]
        plan = RecursivePlan(name, base, step, keys, location, rank, cost, largest=rule is not None and rule[2] == "max")
        found, self.ledgers[name] = fixpoint(plan, max_rounds=max_rounds, rows=rows)
        return found.select(*base.columns)

    def _together(self, group: list[str], rules: list[Rule], recursive: list[Rule], first: dict, facts: dict, selection: dict, max_rounds: int) -> None:
        """Predicates that recurse through each other, round by round."""
        state = {n: materialize(self._best(self._union(first[n]).distinct(), selection.get(n))) for n in group if first[n]}
        delta = dict(state)
        for n in group:
            if n not in state:
                arity = next(len(r.head.terms) for r in rules if r.head.name == n)
                sample = next(iter(state.values()))
                state[n] = delta[n] = sample.select(*[F.col(sample.columns[min(i, len(sample.columns) - 1)]).alias(f"c{i}") for i in range(arity)]).limit(0)
        for _ in range(max_rounds):
            known = facts | state
            found: dict[str, list[DataFrame]] = {n: [] for n in group}
            for rule in recursive:
                for i, literal in enumerate(rule.body):
                    if isinstance(literal, Atom) and literal.name in group:
                        found[rule.head.name].append(compile_rule(rule, known, {i: delta[literal.name]}))
            new = {}
            for n in group:
                if not found[n]:
                    new[n] = delta[n].limit(0)
                    continue
                candidates = self._best(self._union(found[n]).distinct(), selection.get(n))
                new[n] = materialize(self._fresh(candidates, state[n], selection.get(n)))
            if not any(f.head(1) for f in new.values()):
                facts.update(state)
                return
            state = {n: materialize(self._best(state[n].unionByName(new[n]), selection.get(n))) for n in group}
            delta = new
        raise Diverges(f"{', '.join(group)}: still growing after {max_rounds} rounds")

    @staticmethod
    def _best(frame: DataFrame, rule: tuple | None) -> DataFrame:
        """Without selection all facts; with it the least (or greatest) of each group, draws to the least fact."""
        if rule is None:
            return frame
        keys, at, op = rule
        value = F.col(f"c{at}") if op == "min" else -F.col(f"c{at}")
        size = [F.size(c) for c, t in frame.dtypes if t.startswith("array")]
        order = F.struct(value.alias("v"), *[s.alias(f"s{i}") for i, s in enumerate(size)], F.struct(*frame.columns).alias("fact"))
        return frame.groupBy(*[F.col(f"c{k}").alias(f"k{k}") for k in keys]).agg(F.min(order).alias("b")).select("b.fact.*")

    @staticmethod
    def _fresh(candidates: DataFrame, state: DataFrame, rule: tuple | None) -> DataFrame:
        if rule is None:
            return candidates.join(state, candidates.columns, "left_anti")
        keys, at, op = rule
        held = state.select(*[F.col(f"c{k}").alias(f"h{k}") for k in keys], F.col(f"c{at}").alias("held"))
        joined = candidates.join(held, [F.col(f"c{k}") == F.col(f"h{k}") for k in keys], "left")
        better = F.col(f"c{at}") < F.col("held") if op == "min" else F.col(f"c{at}") > F.col("held")
        return joined.where(F.col("held").isNull() | better).select(*candidates.columns)
