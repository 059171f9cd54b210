"""Planted passages, re-parameterised questions, inconsistent slots, both joins, odd rows."""

from gramlens.llm.decontaminate import drop_contaminated, find_contaminated

Q = "If Anna buys 12 apples for 3 dollars each and then Anna sells 12 apples for 5 euros each, how much does Bob lose on Monday"
OTHER = Q.replace("Anna", "Maria").replace("12", "40").replace("3 dollars", "7.5 euros").replace("Bob", "Li")
MIXED = Q.replace("then Anna", "then Carl")


def found(spark, docs, items, **options):
    docs = spark.createDataFrame([(*d, 4) for d in docs], "doc_id long, text string, n long")
    items = spark.createDataFrame([(*i, 4) for i in items], "item_id long, text string, n long")
    stay = drop_contaminated(docs, items, **options)
    assert stay.columns == docs.columns
    hits = find_contaminated(docs, items, **options).collect()
    gone = {(r.doc_id, r["__k1"]) for r in hits}
    assert stay.count() == docs.count() - sum((r.doc_id, r.h) in gone for r in docs.selectExpr("doc_id", "xxhash64(doc_id, text, doc_id is null, text is null) h").collect())
    return sorted((str(r.doc_id), r.item_id) for r in hits)


def test_cases(spark):
    items = [(1, Q), (1, Q), (2, None), (3, ""), (4, "short one of five words"), (5, "he has 7 and 7")]
    docs = [(1, f"Before this. {Q}. After that."), (2, OTHER.lower()), (3, f"x y z {OTHER} tail"), (4, f"x {MIXED} tail"), (5, None), (6, ""), (7, "plain words " * 20_000),
            (8, "some short one of five words here"), (None, f"lead {Q}"), (9, Q), (9, Q), (10, " ".join(Q.split()[:9])), (11, "now he has 9 and 9 left"), (12, "now he has 9 and 8 left")]
    want = [("1", 1), ("11", 5), ("2", 1), ("3", 1), ("8", 4), ("9", 1), ("None", 1)]
    assert found(spark, docs, items) == want
    assert found(spark, docs, items, broadcast_windows=0) == want
    assert found(spark, docs[:0], items) == [] and found(spark, docs, items[:0]) == []


def test_verbatim_passages_of_the_table(spark):
    d = "/root/testdata/sf0.01"
    docs, items = spark.read.parquet(f"{d}/documents.parquet"), spark.read.parquet(f"{d}/benchmark.parquet")
    texts = [(r.item_id, r.text) for r in items.collect()]
    planted = {r.doc_id for r in docs.collect() for _, t in texts if t in r.text}
    assert planted and {r.doc_id for r in find_contaminated(docs, items).collect()} == planted


def test_names_that_open_sentences_and_names_of_other_lengths(spark):
    apples = "Tom has 3 red apples in a bag. Mary gives him 4 more of them. Tom eats 2 apples after lunch. How many apples are left?"
    train = "A train leaves Paris at 9 and reaches Lyon by noon. Then it goes from Lyon to Nice with 80 people. How long does Nice wait for Paris?"
    swap = lambda t, *pairs: [t := t.replace(a, b) for a, b in pairs][-1]
    other = swap(apples, ("Tom", "Ben"), ("Mary", "Lucy"), ("3", "30"), ("4", "7"), ("2", "11"))
    far = swap(train, ("Paris", "New York"), ("Lyon", "San Diego"), ("Nice", "Salt Lake City"), ("80", "95"))
    split = swap(other, ("Ben eats", "Carl eats"))
    items = [(1, apples), (2, train), (3, "Where was Bob")]
    docs = [(1, f"Lead. {other} Tail."), (2, far), (3, f"x\n{other}"), (4, split), (5, "There was Tim and This was Kim"), (6, "WORDS 3 IN 4 CAPITALS 5 ONLY 6 " * 20)]
    want = [("1", 1), ("2", 2), ("3", 1)]
    assert found(spark, docs, items) == want
    assert found(spark, docs, items, broadcast_windows=0) == want


def test_coverage_is_summed_over_the_diagonals_of_an_item(spark):
    item = "one red two blue three green four black five white six pink seven grey eight brown nine gold ten silver"
    words = item.split()
    doc = " ".join(words[:9]) + " something of its own between them " + " ".join(words[9:18])
    assert found(spark, [(1, doc), (2, " ".join(words[:9]))], [(1, item)]) == [("1", 1)]


def test_long_runs_do_not_need_a_deep_stack(spark):
    """Some 3000 capitalised words in a row, or parts of a number, ended the executor."""
    item = "The river bank has seven old boats near the wooden bridge today"
    docs = [(1, "WORD " * 60_000), (2, "1." * 60_000 + "1"), (3, "WORD " * 30_000 + f". {item}. " + "7,1," * 30_000)]
    assert found(spark, docs, [(1, item)]) == [("3", 1)]
