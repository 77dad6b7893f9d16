from pyspark.sql import functions as F

from matchcast.functions import text as T

L = T.Lattice.ascii()


def test_tokens_and_keys(spark):
    row = spark.createDataFrame([("To: Bob\n 12:30 x",)], "text string").select(T.tokenize("text").alias("t"), T.marked_tokens("text").alias("m")).select("t", T.ngram_array(F.col("t"), 2).alias("two"), T.surface_array(F.col("m"), 3).alias("three")).first()
    assert row.t == ["To", ":", "Bob", "12", ":", "30", "x"]
    assert row.two == ["To :", ": Bob", "Bob 12", "12 :", ": 30", "30 x"]
    assert row.three == ["To: Bob", ": Bob 12", "Bob 12:", "12:30", ":30 x"]


def test_null_empty_and_short_texts(spark):
    df = spark.createDataFrame([(None,), ("",), ("a",)], "text string").select(T.tokenize("text").alias("t"))
    assert [len(r.x) for r in df.select(T.ngram_array(F.col("t"), 3).alias("x")).collect()] == [0, 0, 0]


def test_lattice():
    assert L.chain("a") == ["a", T.LOWER, T.ALPHA] and L.chain(".") == ["."]
    assert L.roll("aB1", 1) == "a" + T.UPPER + "1"
    assert L.covers(T.ALPHA + "b", "ab") and not L.covers("a", T.LOWER) and not L.covers(T.DIGIT, "a")
    assert L.members(T.ALPHA) == L.members(T.UPPER) | L.members(T.LOWER)
    # containment is transitive
    chars = ["a", "A", "1", T.LOWER, T.UPPER, T.DIGIT, T.ALPHA]
    assert all(L.covers(x, z) for x in chars for y in chars for z in chars if L.covers(x, y) and L.covers(y, z))


def test_shape_columns(spark):
    row = spark.createDataFrame([("Ab1.é",)], "g string").select(T.shape2(F.col("g")).alias("a"), T.shape3(F.col("g")).alias("b"), T.Lattice.unicode().shape(F.col("g"), 1).alias("c")).first()
    assert row.a == T.UPPER + T.LOWER + T.DIGIT + ".é"
    assert row.b == T.ALPHA * 2 + T.DIGIT + ".é"
    assert row.c == T.UPPER + T.LOWER + T.DIGIT + "." + T.LOWER


def test_contains_any(spark):
    df = spark.createDataFrame([(1, "one of the (MIT)"), (2, "often there"), (3, None)], "id int, text string")
    assert [r.id for r in df.where(T.contains_any(F.col("text"), ["of the", "x"])).collect()] == [1]


def test_patterns_are_tried_at_their_widths(spark):
    """Ends of line after a match, no grams at all, repeated and unbounded patterns; one gram against few of many patterns."""
    from matchcast.operators import truth
    from matchcast.regexir.parse import widths

    assert [widths(p) for p in ("abc", r"a\d{2,3}", "(ab|c)?", r"\w+x", "[a-c]", "^a$", "(")] == [(3, 3), (3, 4), (0, 2), (2, None), (1, 1), (1, 1), (0, None)]
    rows = [("abc", 2), ("abc\u2028", 3), ("ab", 5), ("", 7), (None, 11), ("x12", 13), ("\U0001f600b", 17)]
    grams = spark.createDataFrame(rows, "gram string, cnt long")
    work = [("1", "abc"), ("2", "ab|abc"), ("3", r"\w*"), ("4", r"[a-z]\d{2}"), ("5", "nothing"), ("1", "abc"), ("6", ".b")]
    assert [(r.regex_id, r.actual) for r in truth.regex_bounded(grams, work).orderBy("regex_id").collect()] == [("1", 5), ("1", 5), ("2", 10), ("3", 30), ("4", 13), ("5", 0), ("6", 22)]
    assert {r.actual for r in truth.regex_bounded(grams.limit(0), work).collect()} == {0}


def test_regexes_joined_for_a_first_look_keep_their_own_matches(spark):
    from matchcast.operators import truth
    from matchcast.regexir.parse import parses

    work = [("a", r"a|ab"), ("b", r"[ab]*+b"), ("c", r"[ab]+b"), ("d", r"(x)\1"), ("e", r"(?i)ABA"), ("f", r"b?")]
    assert [r for r, p in work if not parses(p)] == ["d", "e"]
    grams = spark.createDataFrame([("ab", 1), ("xx", 2), ("aba", 4), ("abb", 8), ("", 16)], "gram string, cnt long")
    got = {r.regex_id: (r.all, r.some) for r in truth.regex_sums(grams, work, all=F.col("cnt"), some=F.when(F.col("cnt") > 1, F.col("cnt"))).collect()}
    assert got == {"a": (1, 0), "b": (0, 0), "c": (9, 8), "d": (2, 2), "e": (4, 4), "f": (16, 16)}
