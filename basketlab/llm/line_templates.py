"""Line dedup with a log-template tree of fixed depth, in DataFrame functions only.

A line is trimmed and split at white space; tokens that hold an ASCII digit become `<*>`. The tree's first
level is the number of tokens, the next levels are the `depth` leading tokens; a leaf holds the lines that
agree on these. Inside a leaf a token stays literal at its place when it stands there in at least
`min_docs` (line form, document) pairs and in at least one in `SHARE` of the leaf's pairs, and is generalised
to `<*>` otherwise, so what is variable stays so however large the corpus is; the literal and general
places are the line's template. A line that keeps fewer than half of its tokens is its own template. The
tree is thus a function of the corpus, not of the order of arrival.

A template that occurs in at least `min_docs` documents is recurring: its lines are dropped from every
document but the one with the smallest id (`keep_first=False` drops them there too). Other lines, and
blank lines, stay as they are.

Only hashes are shuffled for all lines: 128 bits name a form and 64 bits its leaf; tokens are exploded only for the
distinct forms of leaves that hold several forms and enough documents. A line counts once for each document before it is
counted over documents, and that count is summed before the shuffle. The joins that bring a verdict back to the lines
meet all lines of a form on its name; a form that fills the corpus makes a large partition there, which Spark's
handling of skewed joins splits.

Defined cases: null texts have no lines and stay null; a null id counts as one document of its own and
never comes first; rows repeated in full share their fate; an empty table gives no rows; columns beyond id
and text pass through untouched.
"""

from __future__ import annotations

import uuid

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from basketlab.runtime import Stage, release

HOLE = "<*>"
DEPTH = 3
MIN_DOCS = 3
SHARE = 10
LEAF_BITS = 1 << 25  # 4 MB of bitmap, broadcast
OWN = ["own", "twin"]  # two hashes that name a form
TEMPLATE = ["template", "mate"]


def _form(line: Column) -> Column:
    """The line with tokens that hold a digit generalised, white space made single. Plain lines skip the patterns."""
    odd = line.rlike(r"[0-9\t\r\f\x0B]|  ")
    single = F.trim(F.regexp_replace(line, r"[\s\x0B]+", " "))
    return F.when(odd, F.regexp_replace(single, r"(?<![^ ])[^ 0-9]*+[0-9][^ ]*+", HOLE)).otherwise(F.trim(line))


def _names(form: Column) -> list[Column]:
    return [F.xxhash64(form).alias("own"), F.xxhash64(F.lit(1), form).alias("twin")]


def _lines(docs: DataFrame, id_col: str, text_col: str, depth: int) -> DataFrame:
    """id, copy, at, form, leaf and names of every line that has a token."""
    d = docs.where(F.col(text_col).isNotNull()).select(F.col(id_col).cast("long").alias("id"), F.xxhash64(text_col).alias("copy"), F.posexplode(F.split(text_col, "\n", -1)).alias("at", "line"))
    # the test is on the line, not on its form: a filter on the form would be pushed down and compute it twice
    d = d.where(F.btrim("line", F.lit(" \t\r\f\x0b")) != "").select("id", "copy", "at", _form(F.col("line")).alias("form"))
    size = F.length("form") - F.length(F.replace("form", F.lit(" "), F.lit(""))) + 1
    lead = F.substring_index("form", " ", depth)
    return d.select("id", "copy", "at", "form", F.xxhash64(size, lead).alias("leaf"), *_names(F.col("form")))


def recurring_lines(spark: SparkSession, docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", depth: int = DEPTH, min_docs: int = MIN_DOCS, keep_first: bool = True) -> Stage:
    """Staged (id, copy, dropped): the line numbers to drop from each document that loses any."""
    lines = _lines(docs, id_col, text_col, depth)
    keys = Stage(spark, lines.select("id", "copy", "at", "leaf", *OWN), "line-keys")
    pairs = keys.df.groupBy("leaf", *OWN, "id").agg(F.lit(1).alias("one"))
    forms = Stage(spark, pairs.groupBy("leaf", *OWN).agg(F.count("*").alias("docs"), F.min("id").alias("first")), "line-forms")
    release(spark)

    mixed = forms.df.groupBy("leaf").agg(F.count("*").alias("forms"), F.sum("docs").alias("total")).where(F.expr(f"forms > 1 and total >= {min_docs}")).select("leaf", "total")
    wanted = Stage(spark, forms.df.join(mixed, "leaf"), "line-mixed")
    # one line of each wanted form brings its text; a bitmap of fixed size keeps other leaves' lines out of the shuffle
    marks = wanted.df.select(F.pmod(F.xxhash64("leaf"), F.lit(LEAF_BITS)).alias("b")).groupBy(F.bitmap_bucket_number("b").alias("bucket")).agg(F.bitmap_construct_agg(F.bitmap_bit_position("b")).alias("map"))
    b = F.pmod(F.xxhash64("leaf"), F.lit(LEAF_BITS))
    byte = F.conv(F.hex(F.substring("map", (F.bitmap_bit_position(b) / 8).cast("int") + 1, F.lit(1))), 16, 10).cast("int")
    near = lines.drop(*OWN).join(F.broadcast(marks), F.bitmap_bucket_number(b) == F.col("bucket")).where(F.call_function("getbit", byte, F.pmod(F.bitmap_bit_position(b), F.lit(8)).cast("int")) == 1)
    seen = near.select("id", *_names(F.col("form")), "form").join(wanted.df.select(*OWN, F.col("first").alias("w")).distinct(), OWN).where(F.col("id").eqNullSafe(F.col("w"))).groupBy(*OWN).agg(F.first("form").alias("form"))
    tokens = seen.select(*OWN, F.posexplode(F.split("form", " ")).alias("place", "token")).join(wanted.df.select("leaf", *OWN, "docs", "total"), OWN)
    tokens = Stage(spark, tokens.select("leaf", *OWN, "place", "docs", "total", F.xxhash64("token").alias("token")), "line-tokens")
    release(spark)
    steady = tokens.df.groupBy("leaf", "place", "token").agg(F.sum("docs").alias("n"), F.max("total").alias("total")).where((F.col("n") >= min_docs) & (F.col("n") * SHARE >= F.col("total"))).drop("n", "total")
    placed = tokens.df.join(steady.withColumn("stays", F.lit(True)), ["leaf", "place", "token"], "left").withColumn("stays", F.coalesce("stays", F.lit(False)) | (F.col("place") < depth))
    sign = F.xxhash64("place", F.when(F.col("stays"), F.col("token")))
    templates = placed.groupBy("leaf", *OWN).agg(F.sum(F.col("stays").cast("int")).alias("kept"), F.count("*").alias("size"), F.sum(F.shiftright(sign, 32)).alias("a"), F.bit_xor(sign).alias("b"))
    general = F.col("kept") * 2 >= F.col("size")
    names = [F.when(general, h).otherwise(F.col(o)).alias(t) for h, o, t in zip((F.xxhash64("leaf", "a", "b"), F.xxhash64(F.lit(1), F.col("b"), F.col("a"), F.col("leaf"))), OWN, TEMPLATE, strict=True)]
    templates = Stage(spark, templates.select(*OWN, *names), "line-templates")
    tokens.drop()

    # documents of each template: of a form alone in its template the counts are known already
    of = pairs.join(templates.df, OWN)
    joint = of.groupBy(*TEMPLATE, "id").agg(F.lit(1).alias("one")).groupBy(*TEMPLATE).agg(F.count("*").alias("docs"), F.min("id").alias("first")).where(F.col("docs") >= min_docs)
    grouped = templates.df.join(joint, TEMPLATE).select(*OWN, "first")
    single = forms.df.join(wanted.df.select(*OWN), OWN, "left_anti").where(F.col("docs") >= min_docs).select(*OWN, "first")
    bad = Stage(spark, grouped.unionByName(single), "line-recurring")
    lost = keys.df.select("id", "copy", "at", *OWN).join(bad.df, OWN)
    if keep_first:
        lost = lost.where(~F.col("id").eqNullSafe(F.col("first")))
    out = Stage(spark, lost.groupBy("id", "copy").agg(F.collect_set("at").alias("dropped")), "line-dropped")
    for s in (keys, forms, wanted, templates, bad):
        s.drop()
    release(spark)
    return out


def _free(name: str, taken: list[str]) -> str:
    """The name, with underscores where a column has it already (column names do not tell cases apart)."""
    low = {c.lower() for c in taken}
    while name.lower() in low:
        name += "_"
    return name


def drop_recurring(spark: SparkSession, docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", depth: int = DEPTH, min_docs: int = MIN_DOCS, keep_first: bool = True) -> DataFrame:
    """docs with the recurring lines cut from text_col, and n_lines, n_dropped (with underscores after them where docs has such columns)."""
    own, copy, gone, mark, cut = (f"{x}_{uuid.uuid4().hex}" for x in ("id", "copy", "dropped", "mark", "cut"))
    n_lines, n_dropped = _free("n_lines", docs.columns), _free("n_dropped", docs.columns)
    lost = recurring_lines(spark, docs, id_col, text_col, depth, min_docs, keep_first).df.select(F.col("id").alias(own), F.col("copy").alias(copy), F.col("dropped").alias(gone))
    both = docs.withColumn(mark, F.xxhash64(text_col)).join(lost, F.col(id_col).cast("long").eqNullSafe(F.col(own)) & (F.col(mark) == F.col(copy)), "left")
    split = F.split(text_col, "\n", -1)
    kept = F.array_except(F.sequence(F.lit(0), F.size(split) - 1), F.col(gone))
    rest = F.when(F.col(gone).isNull(), F.col(text_col)).otherwise(F.array_join(F.transform(kept, lambda i: F.get(split, i)), "\n"))
    lines = F.when(F.col(text_col).isNull(), 0).otherwise(F.size(split)).cast("long")
    dropped = F.when(F.col(gone).isNull(), 0).otherwise(F.size(gone)).cast("long")
    return both.select(*[rest.alias(c) if c == text_col else F.col(c) for c in docs.columns], lines.alias(n_lines), dropped.alias(n_dropped))


def op2_line_templates(spark: SparkSession, sf_dir: str) -> DataFrame:
    out = drop_recurring(spark, spark.read.parquet(f"{sf_dir}/documents.parquet").select("doc_id", "text"))
    return out.select("doc_id", "n_lines", "n_dropped", F.sha2("text", 256).alias("kept_sha256"))


SQL = r"""
WITH l AS (SELECT doc_id, pos, (regexp_replace(trim(regexp_replace(line, '[\s\x0B]+', ' ', 'g')), '[^ ]*[0-9][^ ]*', '<*>', 'g')) AS form
  FROM (SELECT doc_id, unnest(string_split(text, chr(10))) AS line, unnest(range(0, len(string_split(text, chr(10))))) AS pos FROM documents WHERE text IS NOT NULL)),
f AS (SELECT doc_id, pos, form, string_split(form, ' ') AS ts FROM l WHERE form <> ''),
k AS (SELECT *, len(ts) || '|' || array_to_string(ts[1:3], ' ') AS leaf FROM f),
p AS (SELECT DISTINCT leaf, form, ts, doc_id FROM k),
m AS (SELECT leaf, form, any_value(ts) AS ts, count(*) AS docs FROM p GROUP BY 1, 2),
x AS (SELECT leaf, sum(docs) AS total FROM m GROUP BY 1 HAVING count(*) > 1 AND sum(docs) >= 3),
t AS (SELECT m.leaf, form, docs, total, unnest(ts) AS tok, unnest(range(0, len(ts))) AS place FROM m JOIN x ON x.leaf = m.leaf),
s AS (SELECT leaf, place, tok FROM t GROUP BY 1, 2, 3 HAVING sum(docs) >= 3 AND 10 * sum(docs) >= max(total)),
q AS (SELECT t.leaf, t.form, list(CASE WHEN s.tok IS NOT NULL OR t.place < 3 THEN t.tok END ORDER BY t.place) AS lit FROM t LEFT JOIN s ON s.leaf = t.leaf AND s.place = t.place AND s.tok = t.tok GROUP BY 1, 2),
e AS (SELECT leaf, form, CASE WHEN 2 * len(list_filter(lit, lambda z: z IS NOT NULL)) >= len(lit) THEN leaf || '~' || lit::VARCHAR ELSE form END AS template FROM q),
a AS (SELECT p.doc_id, p.leaf, p.form, coalesce(e.template, p.form) AS template FROM p LEFT JOIN e ON e.leaf = p.leaf AND e.form = p.form),
r AS (SELECT template, min(doc_id) AS low FROM (SELECT DISTINCT template, doc_id FROM a) GROUP BY 1 HAVING count(*) >= 3),
g AS (SELECT k.doc_id, list(k.pos) AS ats FROM k JOIN a ON a.doc_id = k.doc_id AND a.form = k.form JOIN r ON r.template = a.template WHERE k.doc_id <> r.low GROUP BY 1)
SELECT d.doc_id, (CASE WHEN text IS NULL THEN 0 ELSE len(string_split(text, chr(10))) END)::BIGINT AS n_lines, coalesce(len(ats), 0)::BIGINT AS n_dropped,
  sha256(CASE WHEN ats IS NULL THEN text ELSE coalesce(array_to_string(list_transform(list_filter(range(0, len(string_split(text, chr(10)))), lambda i: NOT list_contains(ats, i)), lambda i: string_split(text, chr(10))[i + 1]), chr(10)), '') END) AS kept_sha256
FROM documents d LEFT JOIN g ON g.doc_id = d.doc_id
"""
