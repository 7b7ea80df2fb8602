import pytest

from ruleloom.queries import oracle_sql, queries


def _same(spark, sf, name, df=None):
    """Rows of a query, or of a frame, and of its SQL."""
    import duckdb
    import glob

    c = duckdb.connect()
    c.execute("SET timezone = 'UTC'")
    for path in glob.glob(f"{sf}/*.parquet"):
        c.execute(f"CREATE VIEW {path.rsplit('/', 1)[1].split('.')[0]} AS SELECT * FROM '{path}'")
    df = queries()[name](spark, sf) if df is None else df
    want = c.execute(oracle_sql()[name])
    assert df.columns == [d[0] for d in want.description]
    assert sorted(map(tuple, df.collect()), key=repr) == sorted(want.fetchall(), key=repr)


def test_class_hierarchy_needs_no_points_to(spark, sf, monkeypatch):
    from ruleloom.analyses import clients

    monkeypatch.setattr(clients, "points_to_on_the_fly", lambda *a: pytest.fail("solves the whole analysis"))
    _same(spark, sf, "callgraph_cha")


def _never_collects(monkeypatch, most=1000):
    """Rows of tables stay out of the driver."""
    from pyspark.sql.classic.dataframe import DataFrame

    collect = DataFrame.collect

    def small(df):
        rows = collect(df)
        assert len(rows) <= most, "rows of tables in the driver"
        return rows

    monkeypatch.setattr(DataFrame, "collect", small)


@pytest.mark.parametrize("name", ["baseline_tuple_engine", "dd_local_operations", "baseline_dd_direct"])
def test_whole_relations_stay_out_of_the_driver(spark, sf, monkeypatch, tmp_path, name):
    from ruleloom.operators import parts
    from ruleloom.queries import diagrams

    monkeypatch.setattr(parts, "TASK_ROWS", 500)
    monkeypatch.setattr(diagrams, "TASK_TUPLES", 300, raising=False)
    with monkeypatch.context() as m:
        _never_collects(m)
        df = queries()[name](spark, sf)
        df.write.parquet(out := str(tmp_path / "out"))
    _same(spark, sf, name, spark.read.parquet(out))


@pytest.mark.parametrize("name", ["dd_nodes_two_orders", "orders_count", "toy_holder_ci", "toy_holder_cs", "toy_truth_table", "web_results"])
def test_reads_a_table(spark, sf, name):
    _same(spark, sf, name)
    with pytest.raises(Exception, match="(?i)path.*not.*exist"):
        queries()[name](spark, "/tmp/no-such-tables").collect()


def test_measures_read_facts(spark, sf):
    rows = {r.analysis: r for r in queries()["measure_programs"](spark, sf).collect()}
    assert len(rows) == 7 and rows["points_to"].facts > 1000 and rows["c_pointers"].facts > 1000
    with pytest.raises(Exception, match="(?i)path.*not.*exist"):
        queries()["measure_programs"](spark, "/tmp/no-such-tables")
    left = {(r.what, r.how): r.left for r in queries()["assign_renames"](spark, sf).collect()}
    assert len(left) == 3 and left["variables", "greedy"] < left["variables", "none"]
    with pytest.raises(Exception, match="(?i)path.*not.*exist"):
        queries()["assign_renames"](spark, "/tmp/no-such-tables")


def test_paths_need_no_rounds_of_jobs(spark, sf, monkeypatch):
    from ruleloom.operators import contexts

    monkeypatch.setattr(contexts, "_by_rounds", lambda *a: pytest.fail("components and counts by jobs"), raising=False)
    monkeypatch.setattr(contexts, "components", lambda *a: pytest.fail("components by jobs"))
    _same(spark, sf, "geo_path_counts")


def test_unification_takes_few_tables(spark, sf, monkeypatch):
    """Labels do not move one step a job along copies."""
    from ruleloom import baselines
    from ruleloom.sources import program, scratch

    program.program_facts(spark, sf).inputs("alloc", "copy_edge", "field_store", "field_load", "call_site", "call_arg", "call_result", "formal", "return_var")
    before = len(scratch._made)
    df = baselines.unify_points_to.__wrapped__(spark, sf)
    assert len(scratch._made) - before < 10
    _same(spark, sf, "baseline_unify", df)


def test_direct_loop_in_tasks_and_by_jobs(spark, sf, monkeypatch):
    from ruleloom import baselines
    from ruleloom.operators import parts

    monkeypatch.setattr(parts, "TASK_ROWS", 500)
    with monkeypatch.context() as m:
        m.setattr(baselines, "direct_by_jobs", lambda *a: pytest.fail("rounds are jobs"), raising=False)
        _same(spark, sf, "baseline_direct", baselines.points_to_direct.__wrapped__(spark, sf))
    monkeypatch.setattr(baselines, "DIRECT_ROWS", 1)
    _same(spark, sf, "baseline_direct", baselines.points_to_direct.__wrapped__(spark, sf))


def test_library_models_join_no_unread_offsets(spark, sf, monkeypatch):
    """Pointers meet library calls once for each object, not for each of its offsets."""
    from ruleloom.analyses import contextual

    programs, solve = [], contextual.solve
    with monkeypatch.context() as m:
        m.setattr(contextual, "solve", lambda s, program, inputs: programs.append(program) or solve(s, program, inputs))
        df = contextual.c_points_to_modelled.__wrapped__(spark, sf)["mem"]
    for rule in programs[0].rules:
        for atom in rule.atoms:
            assert len(rule.atoms) == 1 or atom.relation != "pts" or "off" in dict(atom.args), rule
    _same(spark, sf, "c_library_models", df.selectExpr("count(*) AS memory_facts"))


def test_diagrams_of_parts_have_few_levels(monkeypatch):
    """What shares no value shares no diagram: levels follow the largest part, not all facts of a task."""
    from ruleloom import baselines

    levels = []

    class Seen(baselines.Manager):
        def __init__(self, n):
            levels.append(n)
            super().__init__(n)

    monkeypatch.setattr(baselines, "Manager", Seen)
    facts = [[], [], [], []]
    for k in range(0, 10_000, 10):
        for rows, own in zip(facts, ([(k, k), (k + 1, k + 1)], [(k + 2, k), (k + 3, k + 2)], [(k + 4, "f", k + 3)], [(k + 2, "f", k + 1)]), strict=True):
            rows += own
    facts[0] += [(20_000, 7), (20_001, 7), (20_004, 8)]  # one object of two variables: one part
    facts[2] += [(20_002, "f", 20_001)]
    facts[3] += [(20_000, "f", 20_004)]
    facts[1] += [(30_000, 30_001)]  # nothing is allocated
    got = list(baselines._by_diagrams(*facts)) if not hasattr(baselines, "_parts_by_diagrams") else list(baselines._parts_by_diagrams(*facts))
    assert len(got) == len(set(got)) and set(got) == baselines._work_list(*facts)[0] and (20_002, 8) in got
    assert max(levels) <= 2 * 3 + 1 + 2 * 2
    assert list(baselines._parts_by_diagrams([], [], [], [])) == []


def test_renaming_in_order_needs_no_products():
    from ruleloom.dd.local import Manager

    m = Manager(8)
    moved = m.replace(m.build([1, 6, 7, 12], 4), {k: k + 4 for k in range(4)})
    assert not any(key[0] in ("and", "or") for key in m.memo)
    assert {v & 15 for v in m.vectors(moved)} == {1, 6, 7, 12}
    swapped = m.replace(m.build([1, 6, 7, 12], 4), {0: 3, 3: 0})
    assert {v >> 4 for v in m.vectors(swapped)} == {8, 6, 14, 5}
