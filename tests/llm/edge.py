"""Rows with nulls, empty and long texts, ties and repeats, with extra columns whose names the operators use inside."""

CLASH = "fp long, label string, _row string, _h string, _id string, rank int, key long, block int, length int, n long, text_hash long, component_id long, _hits int, _language int, score double, first int, last int, _runs int, _range int, own int, text_len int"
LONG = "lorem ipsum dolor sit amet " * 8000
PASSAGE = "\n".join(" ".join(f"w{i}x{j}" for j in range(20)) for i in range(4))


def documents(spark, rows=None):
    rows = ROWS if rows is None else rows
    extra = [c.split()[1] for c in CLASH.split(", ")]
    filler = [None if t != "string" else "kept" for t in extra]
    return spark.createDataFrame([(*r, "src", *filler) for r in rows], f"doc_id long, text string, lang string, source string, {CLASH}")


ROWS = [
    (1, None, "en"), (2, "", "en"), (3, "   \n\t ", "en"), (4, "one", "en"), (5, LONG, "la"), (6, LONG, "la"), (None, "a text without an id, long enough to be read", "en"), (None, None, None),
    (7, "the quick brown fox jumps over the lazy dog and then it rests", "en"), (7, "the quick brown fox jumps over the lazy dog and then it rests", "en"), (8, "the quick brown fox jumps over the lazy dog and then it rests", "en"),
    (9, "a\n" + PASSAGE + "\nb", "xx"), (10, PASSAGE + "\nother end", "xx"), (11, "12 345 !!! ###", None), (12, "ÀÉÎ ñandú 漢字 кот <|endoftext|>    ½ ①", "en"), (-5, "negative id", "en"),
]
