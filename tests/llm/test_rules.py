"""Boilerplate that the corpus shows: lines that many different texts hold."""

from arbora.llm import rules


def _docs(n, line):
    own = lambda i: f"Text {i} has words of its own, enough of them to pass, and item{i} is one of many that no other text holds."
    return [(i, f"{own(i)}\n{line if i % 2 else '  ' + line.upper()}") for i in range(n)]


def test_a_line_of_many_texts_is_boilerplate(spark):
    line = "Visit our shop in the old town, open daily."  # no phrase of the list
    chars = len(line.replace(" ", ""))
    lost = lambda docs, **more: {(r["doc_id"], r["lost_chars"]) for r in rules.quality_rules(spark.createDataFrame(docs, "doc_id long, text string"), **more).collect()}
    docs = _docs(10, line)
    assert lost(docs, common=10) == {(i, chars) for i in range(10)}
    assert lost(docs) == {(i, 0) for i in range(10)}
    # one text fewer, and copies of a text, which count once
    few = docs[:9] + [(100 + i, docs[0][1]) for i in range(5)]
    assert {n for _, n in lost(few, common=10)} == {0} and len(lost(few, common=10)) == 14
    # a long line is no notice
    assert {n for _, n in lost(_docs(10, line * 6), common=10)} == {0}


def test_verdict_by_lines_of_the_corpus(spark):
    line = "Visit our shop in the old town, open daily from nine to five, with free parking behind the house and a small garden for children."
    docs = [(i, f"Only this part of text {i} is its own, as far as anyone knows.\n{line}") for i in range(12)] + [(None, None), (50, "")]
    t = spark.createDataFrame(docs, "doc_id long, text string")
    assert [r["kept"] for r in rules.quality_rules(t, common=10).collect()] == [False] * 14
    assert sum(r["kept"] for r in rules.quality_rules(t).collect()) == 12


def test_long_lines_are_judged_by_the_corpus(spark):
    # no length is left out: a line of 216 to 288 characters is boilerplate from twice as many texts on
    line = "Visit our shop in the old town, open daily." * 8
    chars = len(line.replace(" ", ""))
    lost = lambda docs: {(r["doc_id"], r["lost_chars"]) for r in rules.quality_rules(spark.createDataFrame(docs, "doc_id long, text string"), common=10).collect()}
    assert rules.SHORT < chars <= 2 * rules.SHORT
    assert {n for _, n in lost(_docs(19, line))} == {0}
    assert lost(_docs(20, line)) == {(i, chars) for i in range(20)}


def test_white_space_and_marks_of_a_text(spark):
    # each line by the rules alone, whatever other lines of its text hold
    good = "A plain sentence,\twith\x0bwords enough\r to be kept here."
    bad = ["A | B | C", "COOKIE settings, here.", "# a # b # c,", "Buy! now! here! again! please, yes!"]
    docs = [(i, f"{good}\n {x}\x0c\n\n{good}") for i, x in enumerate(bad)] + [(9, good)]
    got = {r["doc_id"]: (r["lost_chars"], r["word_chars"]) for r in rules.quality_rules(spark.createDataFrame(docs, "doc_id long, text string")).collect()}
    own = len("".join(good.split()))
    assert got == {i: (len("".join(x.split())), 2 * own + len("".join(x.split()))) for i, x in enumerate(bad)} | {9: (0, own)}
