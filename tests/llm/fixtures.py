"""Small frames that every operator must stand: nulls, empty and very long texts, ties, repeats, clashing names."""

LONG = " ".join(f"word{k % 977}x{k % 31}" for k in range(30_000))
LINE = "This line of text is long enough to be counted as a key of forty."
TEXTS = [
    None, "", " \n\t ", "one", "one two three", "a b c d", LONG, LONG + " tail", LINE, "\t" + LINE.upper() + " \nother", LINE + "\n" + LINE,
    LINE + "\r\nthird", "fourth\n" + LINE, "Licensed under the MIT License.", "mit license mit license gnu general public license", "naïve Σ ΑΣ 日本語 <|endoftext|> it's 42",
    "Released under the MIT License.", "x\x00y\x1cz\u0085 end", "#*$%&|<> " * 60, "same same same " * 40,
]


def documents(spark, texts=TEXTS, extra=True):
    """Documents with repeated texts under other ids, and columns whose names our operators use inside."""
    rows = [(k, t, ("en", "de", None)[k % 3], f"src{k % 2}", len(t or ""), "x", 1) for k, t in enumerate([*texts, *texts[6:9]])]
    df = spark.createDataFrame(rows, "doc_id long, text string, lang string, source string, n_chars long, id string, n long")
    return df if extra else df.drop("id", "n")


def rows(df, *names):
    return sorted((tuple(r[n] for n in names) for r in df.select(*names).collect()), key=repr)
