"""Line de-duplication by a tree of line templates.

A line's fields are what stands between white space; a line is compared with its white space made single blanks.  The tree has
fixed depth: a line goes to the leaf of its number of fields and its first ``LEADING`` fields, fields with a digit being
variable.  A line has several templates:

* itself;
* its form with the fields that hold a digit variable, if ``FEW`` fields stay, or two that are half of the line;
* the one its leaf gives.  Among the different lines of a leaf, a field stays fixed if another line has its value at its
  place too, and over ``RARE`` as many lines as have the value that ranks in the middle of the line's fields.  This does not
  depend on the size of the leaf, on how often a line is repeated, or on other templates in the leaf.  ``FEW`` fields must stay,
  and ``WORDS`` of those without a digit, since less would join unrelated sentences of large leaves;
* for a line of ``GAPS`` fields, its form with one of the leading fields variable, if three others stay.

A template is recurring if ``min_docs`` different texts have it; with ``LONG`` or more fixed fields two are enough; with under
``FEW`` it needs ``STRICT`` times as many, which protects short clean lines.  Copies of one text count once.  A line of a recurring
template is dropped from every row but that of the smallest doc_id (and text), so each template keeps one row.  Nothing else
spares a line: that documents are copies of each other is for document-level de-duplication to say.

Leaves of one line, or of one text, cannot generalise anything and are left out early, which loses nothing.

Defined results: null text stays null, blank lines always stay, the order of lines is kept, a line that stands twice in a
document counts once and both go; rows of equal id and text are treated alike; null ids come after all others and equal ids are
told apart by their text; an empty table gives an empty result.  Other columns pass through; names that start with ``__`` are reserved.
Left out: a line of more than ``GAPS`` fields whose word varies within the leading fields is not generalised there.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from .common import drop_saved, let, n_fields, saved

MIN_DOCS, LEADING = 3, 3
FEW, STRICT, LONG, LONG_DOCS, RARE, WORDS = 4, 3, 50, 2, 0.1, 0.6
GAPS = (4, 7)
#: So many keys are broadcast to the texts at most; beyond, texts and keys are joined by shuffle.
NEAR_ROWS = 500_000
VARIABLE = "<*>"
LAST_ID = 9223372036854775807
#: White space that is neither a blank nor the end of a line, for Java's expressions and for the SQL's.
OTHER = r"[\t\x0B\f\r\x1C-\x1F\x85\xA0\u1680\u2000-\u200A\u2028\u2029\u202F\u205F\u3000]"
#: Characters of these wide ranges are none of them: one greedy run over a text says that it needs no replacement.
PLAIN = r"\A[\n -~\u00A1-\u167F\u3001-\x{10FFFF}]*\z"
OTHER_SQL = r"[\t\x0B\f\r\x1C-\x1F\x{85}\x{A0}\x{1680}\x{2000}-\x{200A}\x{2028}\x{2029}\x{202F}\x{205F}\x{3000}]"


def lines_in(text: Column) -> Column:
    """The lines of a text, with each run of white space made one blank and none at their ends."""
    plain = F.regexp_replace(F.regexp_replace(text, OTHER, " "), " {2,}", " ")
    single = F.when(F.contains(text, F.lit("  ")) | ~text.rlike(PLAIN), plain).otherwise(text)
    return F.transform(F.split(single, "\n"), lambda x: F.trim(x))


def masked(line: Column) -> Column:
    """Fields with a digit become ``<*>``."""
    return F.when(line.rlike("[0-9]"), F.regexp_replace(line, "[^ ]*[0-9][^ ]*", "<*>")).otherwise(line)


def _fixed(fields: Column) -> Column:
    return F.size(F.filter(fields, lambda x: x != VARIABLE))


def _need(fixed: Column, min_docs: int) -> Column:
    """Different texts from which a template with so many fixed fields is recurring."""
    long = F.when(fixed >= LONG, F.lit(min(min_docs, LONG_DOCS)))
    return long.when(fixed >= FEW, F.lit(min_docs)).otherwise(F.lit(STRICT * min_docs)).cast("int")


def _way(key: Column, need: Column) -> Column:
    return F.struct(key.alias("template"), need.alias("need"))


def lines_of(docs: DataFrame) -> DataFrame:
    """Each different line of each row that is not blank: doc_id, text_key, the line and its number of fields."""
    rows = docs.select(F.coalesce(F.col("doc_id"), F.lit(LAST_ID)).alias("doc_id"), F.xxhash64("text").alias("text_key"), lines_in(F.col("text")).alias("lines"))
    lines = rows.select("doc_id", "text_key", F.explode(F.array_distinct("lines")).alias("line")).filter("line <> ''")
    return lines.withColumn("n", n_fields(F.col("line")).cast("int"))


def _gap_ways(line: Column, n: Column, min_docs: int) -> Column:
    """Templates of a short line with one of its leading fields variable."""

    def way(field: Column, k: int) -> Column:
        form = F.concat(F.slice(field, 1, k), F.array(F.lit(VARIABLE)), F.slice(field, k + 2, GAPS[1]))
        key = F.xxhash64(F.lit("gap"), F.lit(k), F.array_join(form, " "))
        stays = (F.get(field, F.lit(k)) != VARIABLE) & (_fixed(field) > 3)
        return F.when(stays, _way(key, _need(_fixed(field) - 1, min_docs)))

    ways = let(F.split(masked(line), " "), lambda field: F.array_compact(F.array(*[way(field, k) for k in range(LEADING)])))
    return F.when(n.between(*GAPS), ways)


def line_keys(docs: DataFrame, min_docs: int = MIN_DOCS) -> DataFrame:
    """What all steps but one need of a line, without its text: its key, leaf, and the templates that no other line decides."""
    line, n = F.col("line"), F.col("n")
    leaf = F.xxhash64(n, masked(F.substring_index(line, " ", LEADING)))
    return saved(lines_of(docs).select("doc_id", "text_key", F.xxhash64(line).alias("line_key"), "n", leaf.alias("leaf"), _gap_ways(line, n, min_docs).alias("gaps")), "linekeys")


def leaf_lines(docs: DataFrame, keys: DataFrame) -> DataFrame:
    """The different lines of leaves that hold several lines of several texts: line_key and the masked line."""
    span = lambda c: (F.min(c).alias(f"{c}_low"), F.max(c).alias(f"{c}_high"))
    leaves = keys.groupBy("leaf").agg(*span("line_key"), *span("text_key"))
    leaves = saved(leaves.filter("line_key_low <> line_key_high AND text_key_low <> text_key_high").select("leaf"), "leaves")
    wanted = saved(keys.select("leaf", "line_key").join(leaves, "leaf", "left_semi").select("line_key").distinct(), "leaflines")
    near = F.broadcast(wanted) if wanted.count() <= NEAR_ROWS else wanted
    lines = lines_of(docs).select(F.xxhash64("line").alias("line_key"), "line").join(near, "line_key", "left_semi")
    # the same line of many rows is folded before and after one shuffle
    found = saved(lines.groupBy("line_key").agg(F.first("line").alias("line")).select("line_key", "line", masked(F.col("line")).alias("mask")), "linekinds")
    drop_saved(leaves)
    drop_saved(wanted)
    return found


def general(kinds: DataFrame) -> DataFrame:
    """Per masked line whose leaf makes fields variable: its template's key and number of fixed fields."""
    mask = F.col("mask")
    leaf = F.xxhash64(n_fields(mask).cast("int"), F.substring_index(mask, " ", LEADING))
    lead = _fixed(F.slice("words", 1, LEADING)).alias("lead")
    masks = kinds.select("mask").distinct().filter(n_fields(mask) > FEW).select(F.xxhash64("mask").alias("mask_key"), leaf.alias("leaf"), F.split("mask", " ").alias("words"))
    masks = saved(masks.select("*", lead, _fixed(F.col("words")).alias("all")), "linemasks")
    own = ("mask_key", "leaf", "lead", "all")
    fields = masks.select(*own, F.posexplode("words").alias("at", "word")).filter((F.col("at") >= LEADING) & (F.col("word") != VARIABLE))
    fields = fields.select(*own, F.xxhash64("leaf", "at", "word").alias("field"))  # one number, which sorts without looking at rows
    shared = saved(fields.groupBy("field").agg(F.count(F.lit(1)).alias("m")).filter("m > 1"), "linefields")
    line = Window.partitionBy("mask_key")  # the fields of one line
    rank = F.greatest(F.ceil(F.col("all") / 2).cast("int") - F.col("lead"), F.lit(1))
    ranked = fields.join(shared, "field").withColumn("place", F.row_number().over(line.orderBy(F.col("m").desc())))
    middle = F.coalesce(F.max(F.when(F.col("place") == rank, F.col("m"))).over(line), F.lit(0))
    kept = ranked.withColumn("middle", middle).filter(F.col("m") > F.col("middle") * F.lit(RARE))
    # which fields stay is told by two sums without order, as a line has each place once
    sums = [F.bit_xor(F.xxhash64(F.lit(k), "field")).alias(f"own{k}") for k in range(2)]
    whole = kept.groupBy(*own).agg(F.count(F.lit(1)).cast("int").alias("n"), *sums).withColumn("stays", F.col("n") + F.col("lead"))
    enough = (F.col("stays") >= FEW) & (F.col("stays") >= F.ceil(F.col("all") * F.lit(WORDS)))
    return whole.filter(enough).select("mask_key", F.xxhash64(F.lit("leaf"), "leaf", "n", "own0", "own1").alias("template"), F.col("stays").alias("fixed"))


def leaf_ways(kinds: DataFrame, min_docs: int = MIN_DOCS) -> DataFrame:
    """(line_key, template, need): the templates of a line that its leaf decides."""
    rows = kinds.select("line_key", F.xxhash64("mask").alias("mask_key"), (F.col("mask") != F.col("line")).alias("digits"), n_fields(F.col("line")).alias("n"), _fixed(F.split("mask", " ")).alias("fixed"))
    stays = (F.col("fixed") >= FEW) | ((F.col("fixed") >= 2) & (2 * F.col("fixed") >= F.col("n")))
    own = rows.filter(F.col("digits") & stays).select("line_key", F.xxhash64(F.lit("mask"), "mask_key").alias("template"), _need(F.col("fixed"), min_docs).alias("need"))
    given = rows.select("line_key", "mask_key").join(general(kinds), "mask_key").select("line_key", "template", _need(F.col("fixed"), min_docs).alias("need"))
    return saved(own.unionByName(given), "lineways")


def recurring(docs: DataFrame, min_docs: int = MIN_DOCS) -> DataFrame:
    """Lines to drop: doc_id, text_key and the line's key."""
    keys = line_keys(docs, min_docs)
    kinds = leaf_lines(docs, keys)
    ways = leaf_ways(kinds, min_docs)
    row = ("doc_id", "text_key", "line_key")
    literal = _way(F.xxhash64(F.lit("line"), "line_key"), _need(F.col("n"), min_docs))
    own = keys.select(*row, literal.alias("x")).unionByName(keys.filter("gaps IS NOT NULL").select(*row, F.explode("gaps").alias("x"))).select(*row, "x.template", "x.need")
    found = own.unionByName(keys.select(*row).join(ways, "line_key").select(*row, "template", "need"))
    # most templates stand in one text: only those of several are counted, so that neither the counts nor the last join sort all lines
    several = found.groupBy("template").agg(F.min("text_key").alias("low"), F.max("text_key").alias("high")).filter(F.lit(min_docs < 2) | (F.col("low") != F.col("high")))
    several = saved(several.select("template"), "several")
    found = saved(found.join(several, "template", "left_semi"), "found")
    first = F.min(F.struct("doc_id", "text_key")).alias("first")
    often = found.groupBy("template").agg(F.count_distinct("text_key").alias("n"), first, F.max("need").alias("need")).filter("n >= need")
    often = saved(often.select("template", "first"), "templates")  # read again, both sides of the next join are dealt out anew and hot keys split
    out = saved(found.join(often, "template").filter(F.struct("doc_id", "text_key") != F.col("first")).select(*row), "gonelines")
    for t in (keys, kinds, ways, several, found, often):
        drop_saved(t)
    return out


def clean(docs: DataFrame, min_docs: int = MIN_DOCS) -> DataFrame:
    """``docs`` with recurring lines removed from ``text``, and beside it ``__n_lines`` and ``__n_dropped``."""
    gone = recurring(docs, min_docs).groupBy(F.col("doc_id").alias("__id"), F.col("text_key").alias("__key")).agg(F.collect_set("line_key").alias("__gone"))
    rows = docs.withColumn("__row_id", F.coalesce(F.col("doc_id"), F.lit(LAST_ID))).withColumn("__row_key", F.xxhash64("text"))
    rows = rows.join(gone, (F.col("__row_id") == F.col("__id")) & (F.col("__row_key") == F.col("__key")), "left")
    lines = F.split("text", "\n")
    ends = F.octet_length("text") - F.octet_length(F.replace(F.col("text"), F.lit("\n"), F.lit("")))
    pairs = F.zip_with(lines, lines_in(F.col("text")), lambda x, y: F.struct(x.alias("line"), F.xxhash64(y).alias("key")))
    kept = F.transform(F.filter(pairs, lambda x: ~F.array_contains("__gone", x["key"])), lambda x: x["line"])
    rows = rows.withColumn("__lines", F.when(F.col("__gone").isNotNull(), kept)).withColumn("__n_lines", F.coalesce(ends + 1, F.lit(0)).cast("long"))
    rows = rows.withColumn("__n_dropped", F.coalesce(F.col("__n_lines") - F.size("__lines"), F.lit(0)).cast("long"))
    return rows.withColumn("text", F.coalesce(F.array_join("__lines", "\n"), "text")).drop("__row_id", "__row_key", "__id", "__key", "__gone", "__lines")


def report(docs: DataFrame) -> DataFrame:
    """Per row: doc_id, n_lines, n_dropped and the digest of the text that stays."""
    out = clean(docs.select("doc_id", "text"))
    return out.select("doc_id", F.col("__n_lines").alias("n_lines"), F.col("__n_dropped").alias("n_dropped"), F.sha2(F.coalesce("text", F.lit("")), 256).alias("text_sha256"))


def oracle() -> str:
    """The production query over strings instead of keys: every leaf is looked into, every template is compared as text."""
    words = lambda c: f"string_split({c}, ' ')"
    fixed = lambda c: f"len(list_filter({c}, lambda x: x <> '{VARIABLE}'))"
    need = lambda c: f"CASE WHEN {c} >= {LONG} THEN {LONG_DOCS} WHEN {c} >= {FEW} THEN {MIN_DOCS} ELSE {STRICT * MIN_DOCS} END"
    spaced = lambda c: f"trim(regexp_replace(regexp_replace({c}, '{OTHER_SQL}', ' ', 'g'), ' +', ' ', 'g'))"
    gap = lambda k: f"array_to_string(list_concat(list_concat(w[1:{k}], ['{VARIABLE}']), w[{k + 2}:]), ' ')"
    gaps = "\n      ".join(f"UNION ALL SELECT line, 'G{k} ' || {gap(k)}, {need('fixed - 1')} FROM k WHERE total BETWEEN {GAPS[0]} AND {GAPS[1]} AND w[{k + 1}] <> '{VARIABLE}' AND fixed > 3" for k in range(LEADING))
    return f"""
    WITH d AS (SELECT row_number() OVER () AS r, coalesce(doc_id, {LAST_ID}) AS id, doc_id, text FROM documents),
    p AS (SELECT r, id, text, i, line, {spaced('line')} AS s FROM (SELECT r, id, text, generate_subscripts(string_split(text, chr(10)), 1) AS i, unnest(string_split(text, chr(10))) AS line FROM d WHERE text IS NOT NULL)),
    l AS (SELECT DISTINCT r, id, text, s AS line FROM p WHERE s <> ''),
    k AS (SELECT *, len(w) AS total, {fixed('w')} AS fixed, w[1:{LEADING}] AS lead, {fixed(f'w[1:{LEADING}]')} AS lead_fixed
          FROM (SELECT line, mask, {words('mask')} AS w FROM (SELECT DISTINCT line, regexp_replace(line, '[^ ]*[0-9][^ ]*', '{VARIABLE}', 'g') AS mask FROM l))),
    m AS (SELECT DISTINCT mask, w, total, fixed, lead, lead_fixed FROM k WHERE total > {FEW}),
    f AS (SELECT mask, total, lead, unnest(w) AS field, generate_subscripts(w, 1) AS pos FROM m),
    c AS (SELECT total, lead, pos, field, count(*) AS m FROM f WHERE pos > {LEADING} AND field <> '{VARIABLE}' GROUP BY ALL HAVING count(*) > 1),
    g AS (SELECT mask, list({{'a': pos, 'b': field, 'm': m}} ORDER BY pos) AS kept, list(m ORDER BY m DESC) AS ms FROM f JOIN c USING (total, lead, pos, field) GROUP BY mask),
    h AS (SELECT m.*, list_filter(kept, lambda x: x.m > coalesce(ms[greatest(ceil(fixed / 2)::INT - lead_fixed, 1)], 0) * {RARE}) AS kept FROM m JOIN g USING (mask)),
    t AS (SELECT mask, 'T' || total || lead::VARCHAR || list_transform(kept, lambda x: {{'a': x.a, 'b': x.b}})::VARCHAR AS template, len(kept) + lead_fixed AS stays
          FROM h WHERE len(kept) + lead_fixed >= {FEW} AND len(kept) + lead_fixed >= ceil(fixed * {WORDS})),
    w AS (SELECT line, 'L ' || line AS template, {need('total')} AS need FROM k
      UNION ALL SELECT line, 'M ' || mask, {need('fixed')} FROM k WHERE mask <> line AND (fixed >= {FEW} OR (fixed >= 2 AND 2 * fixed >= total))
      UNION ALL SELECT k.line, t.template, {need('t.stays')} FROM k JOIN t USING (mask)
      {gaps}),
    lt AS (SELECT r, id, text, line, template, need FROM l JOIN w USING (line)),
    o AS (SELECT template, min(struct_pack(id := id, t := md5(text))) AS first FROM lt GROUP BY template HAVING count(DISTINCT text) >= max(need)),
    x AS (SELECT DISTINCT lt.r, lt.line FROM lt JOIN o USING (template) WHERE struct_pack(id := lt.id, t := md5(lt.text)) <> o.first),
    q AS (SELECT p.r, count(*) AS n, count(*) FILTER (x.line IS NOT NULL) AS cut, string_agg(p.line, chr(10) ORDER BY i) FILTER (x.line IS NULL) AS new FROM p LEFT JOIN x ON p.r = x.r AND p.s = x.line GROUP BY p.r)
    SELECT doc_id, coalesce(n, 0)::BIGINT AS n_lines, coalesce(cut, 0)::BIGINT AS n_dropped, sha256(CASE WHEN cut > 0 THEN coalesce(new, '') ELSE coalesce(text, '') END) AS text_sha256
    FROM d LEFT JOIN q USING (r)"""
