from ruleloom.llm.line_rules import clean_documents, quality_rows

PROSE = "Sentence {0} speaks of a{0} b{0} c{0} d{0} and of e{0} f{0}."


def brute_repeat(words):
    seen, hit = {}, set()
    for i in range(len(words) - 7):
        seen.setdefault(tuple(words[i : i + 8]), []).append(i)
    for places in seen.values():
        if len(places) > 1:
            hit |= {p + k for p in places for k in range(8)}
    return len(hit)


def test_measures_and_cleaning(spark):
    good = "\n".join(PROSE.format(i) for i in range(6))
    menu = "home | news | about | contact"
    rows = [
        (1, good),
        (2, good + "\n" + menu),
        (3, "\n".join([menu] * 9) + "\n" + PROSE),
        (4, None),
        (5, ""),
        (6, " \n\t\n"),
        (7, "again and again the same eight words are said. " * 9),
        (7, "again and again the same eight words are said. " * 9),
        (8, "tail " * 3000 + "x"),
    ]
    df = spark.createDataFrame(rows, "doc_id long, text string").selectExpr("*", "1 as quality", "2 as n_words")
    out = quality_rows(df).collect()
    assert len(out) == len(rows)
    by = {r.doc_id: r for r in out}
    texts = dict(rows)
    for i, r in by.items():
        words = (texts[i] or "").split()
        assert r.n_words == len(words) and r.n_repeat_words == brute_repeat(words) and r.word_chars == sum(map(len, words))
    assert by[1].kept and by[2].kept and not by[3].kept and by[7].base_failed and not by[4].kept
    kept = {r.doc_id: r for r in clean_documents(df.selectExpr("*", "0 as n_chars")).collect()}
    assert set(kept) == {1, 2} and kept[2].text == good and kept[2].n_chars == len(good)
    assert quality_rows(df.limit(0)).count() == 0


def test_cleaning_keeps_columns_of_any_name(spark):
    good = "\n".join(PROSE.format(i) for i in range(6))
    rows = [(1, good + "\nHome | About | Terms | Help", 7, "mine", "r"), (None, good, 1, None, None), (3, None, 0, "x", "y"), (4, good + "\nTous droits réservés.", 0, "f", "g")]
    df = spark.createDataFrame(rows, "doc_id long, text string, n_chars int, quality string, row string")
    out = {r.doc_id: r for r in clean_documents(df).collect()}
    assert clean_documents(df).columns == df.columns and set(out) == {1, None, 4}
    assert out[1] == (1, good, len(good), "mine", "r") and out[4] == (4, good, len(good), "f", "g")
    assert clean_documents(df.limit(0)).count() == 0
