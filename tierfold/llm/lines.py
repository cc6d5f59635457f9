"""Line dedup by content-defined chunks of lines, in DataFrame functions only.

A text is cut into lines: pieces that end with a newline or with a stop and a space. A rolling hash over the hashes of
two neighbouring lines is taken at each line; a chunk ends where it is smaller than at both neighbours. That depends on
four lines only, so chunks inside a passage are the same wherever it stands. Chunks of two lines or more that occur
in more than one document, byte for byte, are removed but in the first of these.

Short passages often hold no whole chunk. dedup_runs compares all runs of lines instead: a run that an earlier document
has is removed wherever chunks would end.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from tierfold.llm.common import cut, uncut

#: Java regular expression of the places between lines.
LINE_EDGE = r"(?<=\n)|(?<=[.!?,;:] )"
#: A line, as pieces between these places: faster to find than the places. Nothing in it is tried twice.
LINE = r"(?:\A|(?<=\n)|(?<=[.!?,;:] ))[^\n.!?,;:]*+(?:[.!?,;:](?! )[^\n.!?,;:]*+)*+(?:\n|[.!?,;:] |\z)"
#: A chunk has so many lines and characters at least to count as repeated.
LEAST_LINES, LEAST_CHARS = 2, 40
NO_ID = (1 << 63) - 1


def lines_of(text: Column) -> Column:
    """The lines of a text, which put together are the text; one empty line for an empty text."""
    return F.regexp_extract_all(text, F.lit(LINE), F.lit(0))


def chunk_array(lines: str) -> str:
    """SQL: array of (lines, chunk) from the column of lines."""
    return f"""
    transform(array(transform({lines}, x -> xxhash64(x))), h ->
      transform(array(transform(h, (x, i) -> shiftleft(coalesce(get(h, i - 1), 0L), 1) ^ x)), r ->
        transform(array(filter(sequence(0, size(r) - 1), i -> i = size(r) - 1 OR (i > 0 AND r[i] < r[i - 1] AND r[i] <= r[i + 1]))), e ->
          transform(e, (x, k) -> named_struct('lines', x - coalesce(get(e, k - 1), -1), 'chunk', array_join(slice({lines}, coalesce(get(e, k - 1), -1) + 2, x - coalesce(get(e, k - 1), -1)), '')))
        )[0])[0])[0]"""


def digest(chunk: Column) -> Column:
    return F.substring(F.unhex(F.sha2(chunk, 256)), 1, 16)


def dedup_lines(df: DataFrame, id_col: str = "doc_id", text_col: str = "text", least_lines: int = LEAST_LINES, least_chars: int = LEAST_CHARS, counts: bool = False) -> DataFrame:
    """df with text_col cut short by chunks that an earlier document has; with counts, also n_removed (chunks) and n_cut (characters).

    Documents come in order of their integer ids; the first that has a chunk keeps it wherever it stands there. Rows of one
    id are one document, and so are all rows without an id, which come last. Null texts stay null, empty ones empty; a
    text whose chunks are all in earlier documents becomes empty. Repeated rows get the same result. Other columns are
    carried, but those named n_removed or n_cut are replaced when counts is set.

    Equality of chunks is decided on their bytes, as grouping keys; 16 bytes of SHA-256 only carry that decision back. Hot
    chunks combine before the shuffle, and the join on chunks has a plain exchange on either side, which Spark can split.
    Texts are moved twice: as chunks, and to meet their decisions.
    """
    number = F.coalesce(F.col(id_col), F.lit(NO_ID)).cast("long")
    keyed = df.select(number.alias("_id"), F.xxhash64(text_col, F.lit(1)).alias("_k"), *(F.col(c) for c in df.columns))
    listed = keyed.where(F.length(text_col) >= least_chars).select("_id", "_k", lines_of(F.col(text_col)).alias("_l")).select("_id", "_k", F.expr(f"posexplode({chunk_array('_l')})").alias("pos", "c"))
    counted = listed.where((F.col("c.lines") >= least_lines) & (F.length("c.chunk") >= least_chars)).select("_id", "_k", "pos", F.col("c.chunk").alias("chunk"))
    repeated = counted.groupBy("chunk").agg(F.min("_id").alias("first"), F.max("_id").alias("other")).where("first < other")
    owners = cut(repeated.select(digest(F.col("chunk")).alias("d"), "first"), "repeated")
    marks = counted.select("_id", "_k", "pos", digest(F.col("chunk")).alias("d")).join(owners, "d").where("_id > first")
    gone = cut(marks.groupBy("_id", "_k").agg(F.array_sort(F.collect_set("pos")).alias("_gone")), "marks")
    uncut(owners)
    # By shuffle at every size: whether the decisions are few is an accident of the data, and the plan should not turn on it.
    met = keyed.join(gone.hint("merge"), ["_id", "_k"], "left")
    # What stays is what stands between two removed places.
    chunks = "transform(array(_l), l -> " + chunk_array("l") + ")[0]"
    stay = f"""transform(array({chunks}), c -> array_join(transform(sequence(0, size(_gone)), j ->
        array_join(transform(slice(c, coalesce(get(_gone, j - 1), -1) + 2, coalesce(get(_gone, j), size(c)) - coalesce(get(_gone, j - 1), -1) - 1), x -> x.chunk), '')), ''))[0]"""
    met = met.withColumn("_l", F.when(F.col("_gone").isNotNull(), lines_of(F.col(text_col))))
    met = met.withColumn("_t", F.when(F.col("_gone").isNull(), F.col(text_col)).otherwise(F.expr(stay)))
    extra = {"n_removed": F.coalesce(F.size("_gone"), F.lit(0)).cast("bigint"), "n_cut": F.coalesce(F.length(text_col) - F.length("_t"), F.lit(0)).cast("bigint")} if counts else {}
    return met.select(*(F.col("_t").alias(c) if c == text_col else F.col(c) for c in df.columns if c not in extra), *(v.alias(k) for k, v in extra.items()))


def window_starts(lens: str, least_lines: int, least_chars: int) -> str:
    """SQL: for each line the first line of the shortest run that ends with it and is long enough, -1 where none is, from the
    column of the lines' lengths. Usual sizes are tried one by one, as that takes a tenth of the time of a walk."""
    long = max(least_chars, least_lines) + 1  # lines that are enough, as all but the last of a text have characters
    total = lambda n: " + ".join(f"{lens}[y - {j}]" if j else "x" for j in range(n))
    tried = "".join(f" WHEN y < {n - 1} THEN -1 WHEN {total(n)} >= {least_chars} THEN y - {n - 1}" for n in range(least_lines, least_lines + 6))
    enough = f"a.c >= {least_chars} AND a.n >= {least_lines}"
    grow = f"(a, v) -> CASE WHEN {enough} THEN a ELSE named_struct('c', a.c + v, 'n', a.n + 1) END"
    walk = f"aggregate(reverse(slice({lens}, greatest(y - {long - 1}, 0) + 1, least({long}, y + 1))), named_struct('c', 0, 'n', 0), {grow}, a -> IF({enough}, y - a.n + 1, -1))"
    return f"transform({lens}, (x, y) -> CASE{tried} ELSE {walk} END)"


def windows_of(df: DataFrame, lines: str, keys: list[str], least_lines: int, least_chars: int) -> DataFrame:
    """(keys, at, n, d, e): the first line, lines and digest (two longs) of each window, from the column of lines, each window once.

    A window is a run of lines of at least that many lines and characters that has no such run with the same end, or none
    with the same start, inside it. Every line of a long enough run is in a window within the run: the shortest that ends
    there, else the one that starts with the run.

    Windows that end with a line start with the first line of its shortest run or with one that no run ending a line before
    starts with. Outer generators, as others get a filter that makes their arrays a second time; lines
    become windows within one compiled stage, which copies no array.
    """
    lens = df.select(*keys, lines, F.expr(f"transform({lines}, x -> length(x))").alias("_s"))
    ends = lens.select(*keys, lines, F.expr(window_starts("_s", least_lines, least_chars)).alias("_a"))
    each = ends.select(*keys, lines, "_a", F.posexplode_outer("_a").alias("_y", "_last")).where("_last >= 0")
    found = each.select(*keys, lines, "_y", F.explode_outer(F.expr("sequence(least(coalesce(get(_a, _y - 1), -1) + 1, _last), _last)")).alias("at"))
    run = F.expr(f"slice({lines}, at + 1, _y - at + 1)")
    return found.select(*keys, "at", F.expr("_y - at + 1").alias("n"), F.xxhash64(run).alias("d"), F.xxhash64(F.lit(1), run).alias("e"))


def dedup_runs(df: DataFrame, id_col: str = "doc_id", text_col: str = "text", least_lines: int = LEAST_LINES, least_chars: int = LEAST_CHARS, counts: bool = False, within: bool = False) -> DataFrame:
    """df with text_col cut short by the runs of lines that an earlier document has; with counts, also n_removed (lines) and n_cut (characters).

    A line goes where it stands in a run of consecutive lines, least_lines and least_chars long or longer, that occurs in
    one piece in a document of a smaller id. The first document that has a run keeps it; repeats within one document
    stay, but with within, where a line also goes if it stands in a run that the same text has before, without overlap. Ids, nulls, repeated rows and other columns are as in dedup_lines, of which this removes all chunks and more.

    Runs are compared by their shortest windows, one or two for each line, and windows by two 64-bit hashes of their lines,
    with seeds of their own. Windows are written once, without their texts. Hot windows combine before the shuffle, and the join on them has a plain
    exchange on either side, which Spark can split.
    """
    number = F.coalesce(F.col(id_col), F.lit(NO_ID)).cast("long")
    keyed = df.select(number.alias("_id"), F.xxhash64(text_col, F.lit(1)).alias("_k"), *(F.col(c) for c in df.columns))
    listed = keyed.where(F.length(text_col) >= least_chars).select("_id", "_k", lines_of(F.col(text_col)).alias("_l"))
    windows = cut(windows_of(listed, "_l", ["_id", "_k"], least_lines, least_chars), "windows")
    places = windows.groupBy("d", "e")
    if within:  # a window gets a number, which is shorter than its digest
        known = places.agg(F.min("_id").alias("first"), F.count(F.lit(1)).alias("times")).where("times > 1").select("d", "e", "first", F.monotonically_increasing_id().alias("window"))
    else:
        known = places.agg(F.min("_id").alias("first"), F.max("_id").alias("other")).where("first < other").select("d", "e", "first")
    owners = cut(known, "repeated")
    marks = windows.join(owners.hint("merge"), ["d", "e"])
    place = F.struct("at", "n")
    if within:
        # A text's windows meet once: what is equal in it, then all of it. Only a document that has a window first keeps it, at its first place.
        marks = marks.select("_id", "_k", "window", "at", "n", (F.col("_id") > F.col("first")).alias("later")).repartition("_id", "_k")
        same = marks.groupBy("_id", "_k", "window").agg(F.min("at").alias("kept"), F.max("later").alias("all"), F.collect_set(place).alias("w"))
        again = same.select("_id", "_k", F.expr("filter(w, x -> all OR x.at >= kept + x.n)").alias("w")).where("size(w) > 0")
        found = again.groupBy("_id", "_k").agg(F.flatten(F.collect_list("w")).alias("w"))
    else:
        found = marks.where("_id > first").groupBy("_id", "_k").agg(F.collect_set(place).alias("w"))
    covered = F.expr("array_sort(array_distinct(flatten(transform(w, x -> sequence(x.at, x.at + x.n - 1)))))")
    gone = cut(found.select("_id", "_k", covered.alias("_gone")), "marks")
    uncut(owners)
    uncut(windows)
    met = keyed.join(gone.hint("merge"), ["_id", "_k"], "left")
    stay = """array_join(transform(sequence(0, size(_gone)), j ->
        array_join(slice(_l, coalesce(get(_gone, j - 1), -1) + 2, coalesce(get(_gone, j), size(_l)) - coalesce(get(_gone, j - 1), -1) - 1), '')), '')"""
    met = met.withColumn("_l", F.when(F.col("_gone").isNotNull(), lines_of(F.col(text_col))))
    met = met.withColumn("_t", F.when(F.col("_gone").isNull(), F.col(text_col)).otherwise(F.expr(stay)))
    extra = {"n_removed": F.coalesce(F.expr("size(filter(_gone, i -> _l[i] <> ''))"), F.lit(0)).cast("bigint"), "n_cut": F.coalesce(F.length(text_col) - F.length("_t"), F.lit(0)).cast("bigint")} if counts else {}
    return met.select(*(F.col("_t").alias(c) if c == text_col else F.col(c) for c in df.columns if c not in extra), *(v.alias(k) for k, v in extra.items()))
