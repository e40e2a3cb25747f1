"""Licence scans: sparse TF-IDF cosine to templates, and inheritance from directories; DataFrame functions only.

What is compared of a text that has a licence cue anywhere:
- `line`: each line with a cue, by itself and with one or two lines around it, as statements are wrapped;
- `header`: the comment block at the top, without its comment marks;
- `file`: the whole text, if the base name of its path says that it is a licence, or if it is at most
  `file_times` as long as the longest template (a longer one is more than a licence).
Each is a vector of TF-IDF weights over its terms, as is each template; document frequencies are counted over
all compared lines, headers and files, repeats included. Equal ones are merged before anything else, so a
licence line that a third of all documents share is compared once. A row has the licence of its best cosine.

Directories: a licence file is one whose base name says so and that has a licence, or whose whole text is
`least_file` similar to a template. Its licence holds for its directory; a row without one of its own inherits
from its nearest ancestor directory that has one, found by joining the ancestors of each directory with those.

Defined cases: null and empty texts have no licence of their own, and inherit; a null path has no directory
and inherits nothing; repeated rows give repeated rows, and different texts of one id and path are judged by
themselves; between equal cosines the first licence by name decides, as does the greatest cosine and then the
first name between several licence files of a directory; other columns are ignored, whatever their names; an
empty table gives an empty result.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from .common import BROADCAST_BYTES, durable, small_side, spread_join
from .licence_texts import COMMENT, COMMENT_LINE, CUES, LICENCE_FILE, TEMPLATES, TERM_BREAK

ROW = ["id", "path", "version"]


def terms_of(text: Column) -> Column:
    """Terms in lower case, without dots at the ends."""
    trimmed = F.transform(F.split(F.lower(text), TERM_BREAK), lambda t: F.btrim(t, F.lit(".")))
    return F.filter(trimmed, lambda t: t != "")


def units_of(rows: DataFrame, file_times: float) -> DataFrame:
    """(id, path, version, kind, unit, key) of what is compared of the rows (id, path, text) with a cue."""
    longest = max(len(text.split()) for _, text in TEMPLATES)
    cued = rows.where(F.col("text").rlike(CUES)).select("id", "path", F.xxhash64("text").alias("version"), "text", F.split("text", "\n").alias("lines"))
    marked = cued.withColumn("code_at", F.array_position(F.transform("lines", lambda x: ~x.rlike(COMMENT_LINE)), True))
    header = F.array_join(F.transform(F.expr("slice(lines, 1, if(code_at = 0, size(lines), int(code_at) - 1))"), lambda x: F.regexp_replace(x, COMMENT, "")), "\n")
    named = F.coalesce(F.element_at(F.split("path", "/"), -1).rlike(LICENCE_FILE), F.lit(False))
    short = F.size(F.split("text", r"\s+")) <= int(file_times * longest)
    # The lines with a cue are found before they are exploded, with what is around each.
    around = F.expr("""transform(filter(sequence(0, size(lines) - 1), i -> lines[i] rlike cue), i -> struct(
        if(i > 0, lines[i - 1], '') as before, lines[i] as own, coalesce(get(lines, i + 1), '') as after, coalesce(get(lines, i + 2), '') as later))""")
    one = marked.withColumn("cue", F.lit(CUES)).select(*ROW, around.alias("around"), F.when(F.length(header) > 0, header).alias("header"), F.when(named | short, F.col("text")).alias("file"))
    strip = lambda c: F.regexp_replace(c, COMMENT, "")
    joined = lambda *c: F.btrim(F.concat_ws(" ", *map(strip, c)))
    windows = F.flatten(F.transform("around", lambda w: F.array(*(F.struct(F.lit(kind).alias("kind"), joined(*(w[c] for c in names)).alias("unit")) for kind, names in (("line", ["own"]), ("lines", ["own", "after"]), ("lines", ["before", "own"]), ("lines", ["before", "own", "after"]), ("lines", ["own", "after", "later"]))))))
    wholes = F.filter(F.array(F.struct(F.lit("header").alias("kind"), F.col("header").alias("unit")), F.struct(F.lit("file").alias("kind"), F.col("file").alias("unit"))), lambda u: u["unit"].isNotNull())
    return one.select(*ROW, F.inline(F.concat(windows, wholes))).withColumn("key", F.md5("unit"))


def template_table(spark: SparkSession) -> DataFrame:
    pairs = F.array(*(F.struct(F.lit(k).alias("template"), F.lit(licence).alias("licence"), F.lit(text).alias("unit")) for k, (licence, text) in enumerate(TEMPLATES)))
    return spark.range(1).select(F.inline(pairs))


def recognised(units: DataFrame, least: float = 0.55, most_bytes: int = BROADCAST_BYTES) -> DataFrame:
    """(key, licence, cosine) of each different unit that is similar enough to a template."""
    merged = durable(units.groupBy("key").agg(F.first("unit").alias("unit"), F.count("*").alias("n")))
    total = merged.agg(F.coalesce(F.sum("n"), F.lit(0)).alias("total"))
    words = merged.select("key", "n", F.explode(terms_of(F.col("unit"))).alias("term")).groupBy("key", "n", "term").agg(F.count("*").alias("tf"))
    found_in = words.groupBy("term").agg(F.sum("n").alias("df"))
    idf = durable(found_in.join(F.broadcast(total), F.lit(True)).select("term", (F.log((1 + F.col("total")) / (1 + F.col("df"))) + 1).alias("idf")))
    side = small_side(idf, most_bytes)
    weighed = words.join(side, "term").select("key", "term", (F.col("tf") * F.col("idf")).alias("w"))
    # A term that no unit has weighs as one that is found in none.
    unseen = F.log(1 + F.col("total")) + 1
    in_templates = template_table(units.sparkSession).select("template", "licence", F.explode(terms_of(F.col("unit"))).alias("term")).groupBy("template", "licence", "term").agg(F.count("*").alias("tf"))
    known = in_templates.join(F.broadcast(total), F.lit(True)).join(side, "term", "left").select("template", "licence", "term", (F.col("tf") * F.coalesce("idf", unseen)).alias("tw"))
    length = known.groupBy("template").agg(F.sqrt(F.sum(F.col("tw") * F.col("tw"))).alias("template_length"))
    templates = durable(known.join(F.broadcast(length), "template"))  # of fixed size
    norms = weighed.groupBy("key").agg(F.sqrt(F.sum(F.col("w") * F.col("w"))).alias("length"))
    dots = weighed.join(F.broadcast(templates), "term").groupBy("key", "template", "licence", "template_length").agg(F.sum(F.col("w") * F.col("tw")).alias("dot"))
    cosine = dots.join(norms, "key").select("key", "licence", F.least(F.lit(1.0), F.col("dot") / (F.col("length") * F.col("template_length"))).alias("cosine")).where(F.col("cosine") >= least)
    best = cosine.groupBy("key").agg(F.min(F.struct((-F.round("cosine", 9)).alias("minus"), F.col("licence"))).alias("b"))
    return best.select("key", F.col("b.licence").alias("licence"), (-F.col("b.minus")).alias("cosine"))


def directory(path: Column) -> Column:
    return F.regexp_extract(path, r"^(.*)/[^/]*$", 1)


def ancestors(folder: Column) -> Column:
    """The directory and all above it, nearest last."""
    parts = F.split(folder, "/")
    return F.transform(F.sequence(F.lit(1), F.size(parts)), lambda n: F.array_join(F.slice(parts, F.lit(1), n), "/"))


def _joined(rows: DataFrame, values: DataFrame, keys: list[str], how: str, by: list[str], most_bytes: int) -> DataFrame:
    side = small_side(values, most_bytes)
    return rows.join(side, keys, how) if side is not values else spread_join(rows, values, keys, how, by=by)


def scan(docs: DataFrame, path: Column, id_column: str = "doc_id", least: float = 0.55, least_file: float = 0.8, file_times: float = 2.0, most_bytes: int = BROADCAST_BYTES) -> DataFrame:
    """The id, path, licence, cosine, n_lines (recognised lines) and origin of each row of docs.

    origin: 'line', 'header' or 'file' for what in the text shows the licence best, 'inherited' for a licence
    of a directory, null for no licence.
    """
    rows = docs.select(F.col(id_column).alias("id"), path.cast("string").alias("path"), "text")
    units = durable(units_of(rows, file_times))
    hits = _joined(units.select(*ROW, "kind", "key"), durable(recognised(units, least, most_bytes)), ["key"], "inner", ROW, most_bytes).where((F.col("kind") != "file") | (F.col("cosine") >= least_file))
    order = F.when(F.col("kind") == "file", 0).when(F.col("kind") == "header", 1).otherwise(2)
    best = F.min(F.struct((-F.col("cosine")).alias("minus"), F.col("licence"), order.alias("kind")))
    own = hits.groupBy(*ROW).agg(best.alias("b"), F.count_if(F.col("kind") == "line").alias("n_lines"), F.bool_or(F.col("kind") == "file").alias("whole"))
    kinds = F.element_at(F.array(F.lit("file"), F.lit("header"), F.lit("line")), F.col("b.kind") + 1)
    own = durable(own.select(*ROW, F.col("b.licence").alias("licence"), (-F.col("b.minus")).alias("cosine"), "n_lines", kinds.alias("shown"), (F.col("whole") | F.element_at(F.split("path", "/"), -1).rlike(LICENCE_FILE)).alias("is_file")))
    held = own.where(F.col("is_file") & F.col("path").isNotNull()).groupBy(directory(F.col("path")).alias("ancestor")).agg(F.min(F.struct((-F.col("cosine")).alias("minus"), F.col("licence"))).alias("f"))
    held = durable(held.select("ancestor", F.col("f.licence").alias("from_licence"), (-F.col("f.minus")).alias("from_cosine")))
    folders = rows.where(F.col("path").isNotNull()).select(directory(F.col("path")).alias("folder")).distinct()
    above = folders.select("folder", F.explode(ancestors(F.col("folder"))).alias("ancestor"))
    near = _joined(above, held, ["ancestor"], "inner", ["folder"], most_bytes).groupBy("folder").agg(F.max(F.struct(F.length("ancestor").alias("depth"), "from_licence", "from_cosine")).alias("x"))
    near = durable(near.select("folder", "x.from_licence", "x.from_cosine"))
    marks = small_side(own.select(*(F.col(c).alias(f"own_{c}") for c in ROW), "licence", "cosine", "n_lines", "shown"), most_bytes)
    every = rows.select("id", "path", F.xxhash64("text").alias("version"), directory(F.col("path")).alias("folder"))
    same = F.col("id").eqNullSafe(F.col("own_id")) & F.col("path").eqNullSafe(F.col("own_path")) & (F.col("version") == F.col("own_version"))
    named = _joined(every.join(marks, same, "left"), near, ["folder"], "left", ["id", "version"], most_bytes)
    origin = F.coalesce("shown", F.when(F.col("from_licence").isNotNull(), "inherited"))
    return named.select(F.col("id").alias(id_column), "path", F.coalesce("licence", "from_licence").alias("licence"), F.round(F.coalesce("cosine", "from_cosine"), 6).alias("cosine"), F.coalesce("n_lines", F.lit(0)).cast("long").alias("n_lines"), origin.alias("origin"))
