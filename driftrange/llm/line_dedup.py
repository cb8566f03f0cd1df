"""Line deduplication by winnowing, in DataFrame functions only.

A text is its lines, split at line feeds, each known by a 64-bit hash. Fingerprints are hashes of ``gram`` consecutive
lines; of every ``window`` consecutive fingerprints the least (the rightmost of equal ones) is selected. Two equal runs
of at least ``gram + window - 1`` lines thus share a selected fingerprint, whatever lies around them.

Only selected fingerprints are kept, one row for each (text, position), which are fewer rows than there are places
where a run may begin. A row carries the lines around its position as hashes of the runs whose windows selected it.
Fingerprints that occur once are dropped after a pre-aggregated count. The positions of the others are joined, and a match
is extended to both sides as far as the runs around them are equal: of equal runs the first by (doc_id, text hash,
position) stays, and every later one marks its lines, so that marks of neighbouring fingerprints make up whole matches.
Equal runs meet in a pre-aggregated minimum and in joins whose sides Spark may split, so that a line block in a third of
all texts is no single task's.

Defined cases: a null text stays null and an empty one empty; runs of lines of spaces alone are kept; rows with one doc_id
and one text are the same document and lose the same lines; a null doc_id comes first; other columns stay as they are,
but that columns n_lines and n_removed of the input give way to the counts where these are asked for.
"""

from __future__ import annotations

GRAM, WINDOW = 2, 2


def selected(docs, gram: int = GRAM, window: int = WINDOW):
    """The selected fingerprints: (_d, _h, s, f, around), one row for each text and position s (from 1). ``around`` has a
    struct for each window that selected it: o, where its run begins against s, and x, a hash of the run's lines."""
    from pyspark.sql import functions as F

    run = gram + window - 1
    keys = docs.select(F.coalesce("doc_id", F.lit(-(1 << 63))).alias("_d"), F.xxhash64("text").alias("_h"), _lines().alias("_l")).filter(F.size("_l") >= run)
    hashed = keys.select("_d", "_h", F.transform("_l", lambda x: F.xxhash64(x)).alias("_x"), F.transform("_l", lambda x: F.trim(x) == "").alias("_b"))
    grams = hashed.withColumn("_g", F.transform(F.sequence(F.lit(1), F.size("_x") - gram + 1), lambda i: F.xxhash64(F.slice("_x", i, gram))))

    def chosen(j):
        """Of the window that begins at line j: its least fingerprint and where it lies, the run's hash, and whether it is blank."""
        least = F.array_min(F.transform(F.slice("_g", j, window), lambda x, i: F.struct(x.alias("f"), (-i).alias("o"))))
        blank = F.forall(F.slice("_b", j, run), lambda x: x)
        return F.struct(least.alias("m"), j.alias("j"), F.xxhash64(F.lit(run), F.slice("_x", j, run)).alias("x"), blank.alias("blank"))

    def by_position(windows):
        """``windows`` is bound once a text; a position is selected by neighbouring windows only."""
        places = F.array_distinct(F.transform(windows, lambda w: w["j"] - w["m"]["o"]))

        def own(s):
            near = F.slice(windows, F.greatest(s - (window - 1), F.lit(1)), window)
            return F.struct(s.alias("s"), F.filter(near, lambda w: (w["j"] - w["m"]["o"] == s) & ~w["blank"]).alias("w"))

        return F.filter(F.transform(places, own), lambda p: F.size(p["w"]) > 0)

    windows = F.transform(F.sequence(F.lit(1), F.size("_x") - run + 1), chosen)
    rows = grams.select("_d", "_h", F.explode(F.transform(F.array(windows), by_position)[0]).alias("p")).select("_d", "_h", "p.*")
    around = F.transform("w", lambda w: F.struct(w["m"]["o"].alias("o"), w["x"].alias("x")))
    return rows.select("_d", "_h", "s", F.col("w")[0]["m"]["f"].alias("f"), around.alias("around"))


def _lines():
    from pyspark.sql import functions as F

    return F.split(F.coalesce("text", F.lit("")), "\n", -1)


def dedup(docs, gram: int = GRAM, window: int = WINDOW, counts: bool = True):
    """All columns of ``docs``, text without later repeated runs, and with ``counts`` also n_lines and n_removed."""
    from pyspark.sql import functions as F

    run, lines = gram + window - 1, _lines()
    placed = selected(docs, gram, window)
    # dealt by themselves once more: a join of two exchanges is one that Spark may split where a key is frequent
    repeated = placed.groupBy("f").agg(F.count("*").alias("n")).filter("n > 1").select("f").repartition("f")
    at = placed.join(repeated, "f", "left_semi").select("_d", "_h", "f", "s", F.explode("around").alias("e")).select("_d", "_h", "f", (F.col("s") + F.col("e.o")).alias("j"), "e.o", "e.x")
    first = at.groupBy("f", "o", "x").agg(F.min(F.struct("_d", "_h", "j")).alias("first"), F.count("*").alias("n")).filter("n > 1").select("f", "o", "x", "first").repartition("f", "o", "x")
    later = at.join(first, ["f", "o", "x"]).filter(F.struct("_d", "_h", "j") > F.col("first"))
    marks = later.groupBy("_d", "_h").agg(F.collect_set("j").alias("_j"))
    gone = F.array_distinct(F.flatten(F.transform("_j", lambda j: F.sequence(j, j + run - 1))))
    marks = marks.select("_d", "_h", gone.alias("_gone"))

    names, own = docs.columns, "_w"
    while any(c.lower().startswith(own) for c in names):
        own += "_"
    doc, digest, gone = own + "d", own + "h", own + "g"
    marks = marks.select(F.col("_d").alias(doc), F.col("_h").alias(digest), F.col("_gone").alias(gone))
    whole = docs.withColumns({doc: F.coalesce("doc_id", F.lit(-(1 << 63))), digest: F.xxhash64("text")}).join(marks, [doc, digest], "left")

    def without_gone(held):
        """``held`` is bound once a text: a split inside the inner function would run again for every line."""
        stay = F.array_except(F.sequence(F.lit(1), F.size(held)), F.col(gone))
        return F.array_join(F.transform(stay, lambda i: F.element_at(held, i)), "\n")

    kept = F.transform(F.array(lines), without_gone)[0]
    text = F.when(F.col(gone).isNull(), F.col("text")).otherwise(kept).alias("text")
    if not counts:
        return whole.select(*[text if c == "text" else F.col(f"`{c}`") for c in names])
    n_lines, n_removed = F.size(lines).cast("long").alias("n_lines"), F.coalesce(F.size(gone), F.lit(0)).cast("long").alias("n_removed")
    return whole.select(*[text if c == "text" else F.col(f"`{c}`") for c in names if c not in ("n_lines", "n_removed")], n_lines, n_removed)


ORACLE = """
WITH lines AS (
    SELECT doc_id, coalesce(text, '') AS text, string_split(coalesce(text, ''), chr(10)) AS l FROM documents
), starts AS (
    SELECT doc_id, text, l, unnest(range(1, len(l) - 1)) AS j FROM lines WHERE len(l) >= 3
), runs AS (
    SELECT doc_id, text, j, l[j] || chr(10) || l[j + 1] || chr(10) || l[j + 2] AS body FROM starts
    WHERE trim(l[j]) <> '' OR trim(l[j + 1]) <> '' OR trim(l[j + 2]) <> ''
), marked AS (
    SELECT doc_id, text, j FROM (SELECT *, row_number() OVER (PARTITION BY body ORDER BY doc_id, j) AS n FROM runs) WHERE n > 1
), gone AS (
    SELECT doc_id, text, list_distinct(flatten(list([j, j + 1, j + 2]))) AS g FROM marked GROUP BY doc_id, text
)
SELECT lines.doc_id, CAST(len(l) AS BIGINT) AS n_lines, CAST(coalesce(len(g), 0) AS BIGINT) AS n_removed,
    sha256(CASE WHEN g IS NULL THEN lines.text ELSE array_to_string([l[i] FOR i IN range(1, len(l) + 1) IF NOT list_contains(g, i)], chr(10)) END) AS kept_sha256
FROM lines LEFT JOIN gone USING (doc_id, text)
"""
