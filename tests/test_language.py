import pytest

from ruleloom.lang.ast import RuleError
from ruleloom.lang.parser import parse_program
from ruleloom.pattern.language import parse, to_rules, trace_of
from ruleloom.plans import algebra as ra
from ruleloom.plans.assignment import assign_partitioning, assign_variables
from ruleloom.plans.magic import magic
from ruleloom.plans.strata import Loop, nest, prune, stratify

HEADER = """
domain N long
relation edge(src: N, dst: N) input
relation node(n: N) input
relation path(src: N, dst: N) output
relation lonely(n: N) output
"""
PATHS = HEADER + "path(src=a, dst=b) <- edge(src=a, dst=b)\npath(src=a, dst=c) <- path(src=a, dst=b) & edge(src=b, dst=c)\n"


def test_rules_read_and_show():
    p = parse_program(PATHS + "@naive lonely(n=x) <- node(n=x) & not edge(src=x) & x != 3  # comment\n")
    assert str(p.rules[1]) == "path(src=a, dst=c) <- path(src=a, dst=b) & edge(src=b, dst=c)"
    assert p.rules[2].naive and str(p.rules[2].body[2]) == "x != 3"


@pytest.mark.parametrize(
    "rule",
    [
        "path(src=a, dst=b) <- edge(src=a)",
        "path(src=a) <- edge(src=a)",
        "lonely(n=x) <- node(n=x) & not edge(src=y)",
        "lonely(n=x) <- node(n=x) & y < 3",
        "lonely(n=x) <- nothing(n=x)",
        "edge(src=a, dst=a) <- node(n=a)",
        "lonely(n=x) <- node(m=x)",
        "lonely(n=x)",
    ],
)
def test_unsafe_rules_are_refused(rule):
    with pytest.raises(RuleError):
        parse_program(HEADER + rule)


def test_strata():
    p = parse_program(PATHS + "lonely(n=x) <- node(n=x) & not path(src=x)\n")
    assert [s.relations for s in stratify(p)] == [{"path"}, {"lonely"}]
    bad = parse_program(HEADER + "lonely(n=x) <- node(n=x) & not lonely(n=x)\n")
    with pytest.raises(RuleError, match="stratif"):
        stratify(bad)
    p.relations["lonely"] = type(p.relations["lonely"])("lonely", p.relations["lonely"].attributes, "internal")
    assert {r.head.relation for r in prune(p).rules} == {"path"}


def test_small_cycles_nest_inside_large_ones():
    from ruleloom.analyses.points_to import heap_program

    stratum = stratify(heap_program())[0]
    loop = nest(stratum)
    assert loop.depth() >= 2 and len(loop.rules()) == 3
    while any(isinstance(p, Loop) for p in loop.parts):
        loop = next(p for p in loop.parts if isinstance(p, Loop))
    assert [r.atoms[0].relation for r in loop.rules()] == ["copy_edge"]


def test_passes_fuse_and_clean():
    p = parse_program(PATHS)
    tree = ra.to_ra(p, p.rules[1])
    best = ra.optimise(tree, set(ra.PASSES))
    counts, before = ra.operation_counts([best]), ra.operation_counts([tree])
    assert counts["joindrop"] == 1 and counts["join"] == 0 and counts["rename"] <= before["rename"]
    assert ra.invariants(ra.Join(ra.Scan("edge", ("a",)), ra.Scan("node", ("a",))), {"path"})


def test_magic_names_guards():
    from ruleloom.lang.parser import parse_atom

    special, answer = magic(parse_program(PATHS), parse_atom("path(src=1)"), "all")
    assert answer == "path_bf" and any(r.head.relation == "need_path_bf" for r in special.rules)
    assert magic(parse_program(PATHS), parse_atom("path(src=1)"))[1] == "path"


def test_assignment_saves_renames():
    from ruleloom.analyses.points_to import static_program

    p = static_program()
    greedy, none = assign_variables(p), assign_variables(p, mode="none")
    assert greedy.renames < none.renames
    for r in p.relations.values():
        assert len({greedy.blocks[r.name, a] for a in r.columns}) == len(r.columns)
    keys, _ = assign_partitioning(p, {"points_to": 100.0})
    assert keys["points_to"] == "var"


def test_patterns():
    text = """
pattern D(x) gives y
  steps y := x | { t = _.add(_, x) ; y := D(t) }
pattern Q() gives s, bad
  vars bad: 7
  steps s = _.get() ; bad := D(s) ; c.run(bad)
"""
    p = to_rules(parse(text), {"Q"})
    assert [r.head.relation for r in p.rules] == ["D", "D", "Q"]
    assert any(a.relation == "is_a" for a in p.rules[2].atoms)
    assert trace_of("pattern T() gives e\n  steps _.a() ; _.b() | _.c() ; _.d()", "T") == [{"a", "c"}, {"b", "d"}]
    with pytest.raises(RuleError):
        parse("pattern D(x) gives y\n  steps y := D(x) ; _.m(y)")
