import re
from collections import Counter

from chronopane.llm import line_rules
from chronopane.llm.queries import op2_line_rules

W = re.compile(r"[^\x20\x09-\x0D]+")


def base(text):
    t = text or ""
    words = W.findall(t)
    grams = [tuple(words[i : i + 3]) for i in range(len(words) - 2)]
    n = Counter(grams)
    covered = {i + k for i, g in enumerate(grams) if n[g] > 1 for k in range(3)}
    lines = [x for x in t.split("\n") if W.search(x)]
    return len(words), sum(map(len, words)), sum(c in "#*$%&|<>" for c in t), len(lines) - len(set(lines)), len(covered)


CASES = [None, "", " \t\n ", "a", "a b", "a b c", "a b c a b c", "a b c\na b c\n\n", "x " * 500, "#*$%&|<> é日本😀\x0b\x0c\r", "\n\n\n", "a a a a", "One line. " * 40, "The end.\n" * 3]


def test_base_counts(spark):
    docs = spark.createDataFrame([(i, t, 7) for i, t in enumerate(CASES)], "doc_id long, text string, n_words int")
    got = line_rules.clean_lines(docs).orderBy("doc_id").collect()
    for r, t in zip(got, CASES):
        want = base(t)
        assert (r["n_words"], r["word_chars"], r["n_symbols"], r["n_dup_lines"], r["n_repeat_words"]) == want, t
        assert r["base_failed"] == (want[0] < 50 or 100 * want[4] > 50 * want[0])


def test_lines_are_cleaned_first(spark):
    good = " ".join(f"word{i}" for i in range(60)) + "."
    nav = "home | about | contact"
    loud = "BUY NOW CHEAP WATCHES!"
    marked = " ".join(f"w{i}%%%" for i in range(80)) + "."
    docs = spark.createDataFrame([(1, f"{nav}\n{good}\n{loud}"), (2, marked), (3, f"{good}\n" + "no ending here " * 60)], "doc_id long, text string")
    got = {r["doc_id"]: r for r in line_rules.clean_lines(docs).collect()}
    assert got[1]["clean_text"] == good and got[1]["kept"]
    assert not got[2]["kept"] and not got[3]["kept"]


def test_no_python_and_no_shuffle(spark, sf):
    plan = op2_line_rules(spark, sf)._jdf.queryExecution().executedPlan().toString()
    assert "Python" not in plan and "Arrow" not in plan and "Exchange" not in plan


def test_query_keeps_good_documents(spark):
    sf = "/root/testdata/sf0.01"
    labels = {r["doc_id"]: r["quality"] for r in spark.read.parquet(f"{sf}/labels.parquet").collect()}
    rows = [(labels[r["doc_id"]], r["kept"], r["n_words"]) for r in op2_line_rules(spark, sf).collect() if r["doc_id"] in labels]
    good = [k for q, k, n in rows if q == 1 and n >= 50]
    bad = [k for q, k, n in rows if q == 0]
    assert sum(good) >= 0.95 * len(good) and sum(bad) <= 0.3 * len(bad)


def test_boilerplate_in_four_languages(spark):
    good = " ".join(f"word{i}" for i in range(60)) + "."
    lines = ["Please enable JavaScript to go on.", "Alle Rechte vorbehalten, auch die der Übersetzung.", "TOUS DROITS RÉSERVÉS, y compris LA TRADUCTION complète.", "Lea nuestra Política de privacidad.", "Voir les conditions d'utilisation."]
    docs = spark.createDataFrame([(k, f"{good}\n{x}") for k, x in enumerate(lines)] + [(9, f"{good}\nDie Rechte der Leser und der Autoren bleiben.")], "doc_id long, text string")
    got = {r["doc_id"]: r["clean_text"] for r in line_rules.clean_lines(docs).collect()}
    assert all(got[k] == good for k in range(len(lines))) and got[9] != good
