"""Mixing sources to target weights by Pareto order sampling, in DataFrame functions only.

Every source gets a target number of words: weights are shared out by water-filling, no target above
``most`` times the source's own words.  Each document is taken ``floor(target / words)`` times for certain; the
rest of the target is sampled, without replacement and with unequal probability: a document's inclusion odds
are p / (1 - p) with p its words over a number ``scale`` of its source, so that the expected words are the rest of the target.
Documents of ``scale`` words or more have p = 1 and are taken first.  The others are ranked by random odds u / (1 - u) over inclusion
odds, u being a hash of seed and identifier, and taken in rank order until the rest is used up: the sample's size is fixed in words.
What the next document would overshoot is filled from the following ranks by documents that still fit, in a fixed number of passes.

``scale`` follows from the distinct sizes of a source, not from its rows.  The cut of a pass is a rank per source: a
histogram of 1,024 bins of the rank finds the bin it lies in, that bin is divided by 1,024 again, as often as the number of rows asks for,
and an exact running sum is left to some thousand rows, so a source that holds a third of all rows needs no large group anywhere.
The sources themselves are put in order in one task: their number is the number of rows there.

Defined cases: a null or blank text has size 0 and is never taken; a null source is a source of its own,
last in order; repeated rows share rank and fate; a null identifier hashes as the empty text; an empty table gives
an empty result; only the three named columns are read.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql.window import Window

from pairjoin.llm.scratch import column, materialise

WORD = r"[^\x20\x09-\x0D]+"
BINS, BIN_ROWS = 1024, 4096  # bins of a histogram, rows that a bin is not divided below
WEIGHTS = (5, 2, 1)
PASSES = 4
_KEY = "__key"


def n_words(text: Column) -> Column:
    return F.coalesce(F.regexp_count(text, F.lit(WORD)), F.lit(0)).cast("long")


def uniform(id_col: Column, seed: int) -> Column:
    """A number in (0, 1) with 52 random bits, the same in every run."""
    digest = F.md5(F.concat(F.coalesce(id_col.cast("string"), F.lit("")), F.lit(f":{seed}")))
    return (F.conv(F.substring(digest, 1, 13), 16, 10).cast("long").cast("double") + 0.5) / F.lit(float(2**52))


def _source_key(source: Column) -> Column:
    return F.when(source.isNull(), F.lit("-")).otherwise(F.concat(F.lit("+"), source))


def source_targets(sizes: DataFrame, weights: tuple[int, ...] = WEIGHTS, most: float = 3.0) -> DataFrame:
    """``__key, source, source_size, target`` of each source of ``sizes(__key, source, size)``.

    Water-filling in closed form: with sources in the order of ``most * words / weight``, the level of the
    uncapped ones is (total - caps so far) / weight left, and a source is capped if the level passes its ratio.
    """
    totals = sizes.groupBy(_KEY, "source").agg(F.sum("size").alias("source_size"))
    order = Window.orderBy(F.col("source").asc_nulls_last())
    turn = (F.row_number().over(order) - 1) % len(weights)
    weighted = totals.withColumn("weight", F.element_at(F.array(*[F.lit(w) for w in weights]), (turn + 1).cast("int")))
    by_ratio = Window.orderBy(F.col("source_size") * most / F.col("weight"), F.col("source").asc_nulls_last())
    before = by_ratio.rowsBetween(Window.unboundedPreceding, -1)
    everything = Window.partitionBy()
    ranked = weighted.select(
        "*",
        F.sum("source_size").over(everything).alias("total"),
        (F.sum("weight").over(everything) - F.coalesce(F.sum("weight").over(before), F.lit(0))).alias("weight_left"),
        F.coalesce(F.sum("source_size").over(before), F.lit(0)).alias("words_before"),
    )
    level = (F.col("total") - F.col("words_before") * most) / F.col("weight_left")
    capped = level >= F.col("source_size") * most / F.col("weight")
    # The level at the first uncapped source holds for all after it; the levels computed further on are lower.
    shared = F.max(F.when(~capped, level)).over(everything)
    return ranked.select(
        _KEY,
        "source",
        "source_size",
        F.when(capped, F.col("source_size") * most).otherwise(F.col("weight") * shared).cast("double").alias("target"),
    )


def inclusion_scales(sizes: DataFrame, targets: DataFrame) -> DataFrame:
    """``targets`` with ``copies`` for certain, ``scale``, and ``room1``, the words left to the sample after those certain by size.

    With the documents of over s words taken first, the others' words squared over the words left is the scale; it is
    the right one for the greatest s below it.
    """
    copies = F.when(F.col("source_size") > 0, F.floor(F.col("target") / F.col("source_size"))).otherwise(F.lit(0)).cast("long")
    plan = targets.withColumn("copies", copies).withColumn("rest", F.col("target") - F.col("copies") * F.col("source_size"))
    counted = sizes.filter("size > 0").groupBy(_KEY, "size").agg(F.count(F.lit(1)).alias("n"))
    upto = Window.partitionBy(_KEY).orderBy("size").rowsBetween(Window.unboundedPreceding, 0)
    squared = (F.col("size") * F.col("size")).cast("decimal(38,0)") * F.col("n")
    steps = counted.join(plan.select(_KEY, "source_size", "rest"), _KEY).filter("rest > 0")
    steps = steps.withColumns({"above": F.col("source_size") - F.sum(F.col("size") * F.col("n")).over(upto), "squares": F.sum(squared).over(upto).cast("double")})
    left = F.col("rest") - F.col("above")
    fits = steps.filter(F.col("size") * left < F.col("squares"))
    best = fits.groupBy(_KEY).agg(F.max(F.struct(F.col("size"), (F.col("squares") / left).alias("scale"), "above")).alias("best"))
    joined = plan.join(best, _KEY, "left")
    return joined.select(*plan.columns, F.col("best.scale").alias("scale"), F.when(F.col("best").isNull(), F.lit(0.0)).otherwise(F.col("rest") - F.col("best.above")).alias("room1"))


def _selected(p: int) -> Column:
    """Whether passes 1 .. p took the row."""
    out = F.lit(False)
    for k in range(1, p + 1):
        below = (F.col("bin") < F.col(f"bin{k}")) | ((F.col("bin") == F.col(f"bin{k}")) & (F.struct(F.col("rank"), F.col("id")) <= F.struct(F.col(f"rank{k}"), F.col(f"id{k}"))))
        out = out | ((F.col("size") <= F.col(f"room{k}")) & F.coalesce(below, F.lit(False)))
    return out & (F.col("size") > 0)


def _with_rank(rows: DataFrame, plan: DataFrame, depth: int) -> DataFrame:
    """``rank`` of the documents that the sample decides on (else null), and the finest bin of it."""
    odds = F.col("u") / (F.lit(1.0) - F.col("u")) * ((F.col("scale") - F.col("size")) / F.col("size"))
    ranked = rows.join(plan, _KEY).withColumn("rank", F.when((F.col("size") > 0) & (F.col("size") < F.col("scale")), odds))
    return ranked.withColumn("bin", F.floor(F.col("rank") / (F.col("rank") + 1.0) * float(BINS**depth)))


def _depth(rows: int, bin_rows: int) -> int:
    depth = 1
    while rows > bin_rows * BINS**depth and depth < 4:
        depth += 1
    return depth


def _times(passes: int) -> Column:
    sure = F.coalesce((F.col("size") > 0) & (F.col("size") >= F.col("scale")), F.lit(False))
    return F.col("copies") + sure.cast("long") + _selected(passes).cast("long")


def sampling_plan(sizes: DataFrame, weights: tuple[int, ...] = WEIGHTS, most: float = 3.0, passes: int = PASSES, depth: int = 1) -> DataFrame:
    """One row per source: target, certain copies, scale, and the rank where each pass of the sample is cut.

    ``sizes`` has ``__key, source, id, size, u``.
    """
    targets = materialise(source_targets(sizes.select(_KEY, "source", "size"), weights, most), "mix-targets")
    plan = materialise(inclusion_scales(sizes, targets), "mix-scales")
    for k in range(1, passes + 1):
        room = f"room{k}"
        free = _with_rank(sizes.drop("source"), plan, depth).filter(~_selected(k - 1) & F.col("rank").isNotNull() & (F.col("size") <= F.col(room)))
        free = free.select(_KEY, "id", "size", "rank", "bin", room)
        border = totals = None
        for level in range(1, depth + 1):
            fine = F.floor(F.col("bin") / BINS ** (depth - level)).alias("at")
            rows = free.withColumn("base", F.lit(0).cast("long")) if border is None else free.join(border, _KEY).filter(F.floor(F.col("bin") / BINS ** (depth - level + 1)) == F.col("border"))
            bins = rows.groupBy(_KEY, fine, room, "base").agg(F.sum("size").alias("words"))
            bins = bins.withColumn("upto", F.col("base") + F.sum("words").over(Window.partitionBy(_KEY).orderBy("at")))
            if totals is None:
                totals = bins.groupBy(_KEY).agg(F.sum("words").alias("all_words"))
            # The bin that the room ends in; a source whose rows all fit has none.
            border = bins.filter((F.col("upto") > F.col(room)) & (F.col("upto") - F.col("words") <= F.col(room)))
            border = border.select(_KEY, F.col("at").alias("border"), (F.col("upto") - F.col("words")).alias("base"))
            if depth > 1:
                border = materialise(border, "mix-border")
        inside = free.join(border, _KEY).filter(F.col("bin") == F.col("border")).groupBy(_KEY, "rank", "id", "base", room).agg(F.sum("size").alias("words"))
        inside = inside.withColumn("upto", F.col("base") + F.sum("words").over(Window.partitionBy(_KEY).orderBy("rank", "id")))
        cut = inside.filter(F.col("upto") <= F.col(room)).groupBy(_KEY).agg(F.max(F.struct("rank", "id")).alias("cut"), F.max("upto").alias("cut_words"))
        found = totals.join(border, _KEY, "left").join(cut, _KEY, "left").select(
            F.col(_KEY),
            F.coalesce("border", F.lit(BINS**depth).cast("long")).alias(f"bin{k}"),
            F.col("cut.rank").alias(f"rank{k}"),
            F.col("cut.id").alias(f"id{k}"),
            F.when(F.col("base").isNull(), F.col("all_words")).otherwise(F.coalesce("cut_words", "base")).alias("got"),
        )
        plan = plan.join(found, _KEY, "left").withColumn(f"room{k + 1}", F.col(room) - F.coalesce("got", F.lit(0))).drop("got")
        plan = materialise(plan, f"mix-pass{k}")
    return plan


def _sizes(docs: DataFrame, id_col: str, text_col: str, source_col: str, seed: int) -> DataFrame:
    return docs.select(
        _source_key(column(source_col)).alias(_KEY),
        column(source_col).alias("source"),
        column(id_col).alias("id"),
        n_words(column(text_col)).alias("size"),
        uniform(column(id_col), seed).alias("u"),
    )


def mix(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", source_col: str = "source", weights: tuple[int, ...] = WEIGHTS, most: float = 3.0, seed: int = 17, passes: int = PASSES, bin_rows: int = BIN_ROWS) -> DataFrame:
    """One row per input row: ``doc_id, source, size, source_size, target, copies, taken`` (words, repeats counted)."""
    sizes = materialise(_sizes(docs, id_col, text_col, source_col, seed), "mix-sizes")
    depth = _depth(sizes.count(), bin_rows)
    plan = sampling_plan(sizes, weights, most, passes, depth)
    times = _times(passes)
    return _with_rank(sizes.drop("source"), plan, depth).select(F.col("id").alias("doc_id"), "source", "size", "source_size", "target", times.alias("copies"), (times * F.col("size")).alias("taken"))


def mixed_documents(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", source_col: str = "source", weights: tuple[int, ...] = WEIGHTS, most: float = 3.0, seed: int = 17, passes: int = PASSES, bin_rows: int = BIN_ROWS) -> DataFrame:
    """The rows of ``docs``, each repeated as often as the mix takes it.

    The decision is a function of the row and its source's plan, so texts are not shuffled to apply it.
    """
    sizes = materialise(_sizes(docs, id_col, text_col, source_col, seed), "mix-sizes")
    depth = _depth(sizes.count(), bin_rows)
    plan = sampling_plan(sizes, weights, most, passes, depth)
    row = F.struct(*map(column, docs.columns)).alias("__row")
    keyed = docs.select(row, _source_key(column(source_col)).alias(_KEY), column(id_col).alias("id"), n_words(column(text_col)).alias("size"), uniform(column(id_col), seed).alias("u"))
    taken = _with_rank(keyed, plan, depth).filter("size > 0").select("__row", F.explode(F.array_repeat(F.lit(0), _times(passes).cast("int"))))
    return taken.select("__row.*")


def oracle() -> str:
    """The same mix in DuckDB SQL for the default parameters, with one running sum a pass instead of bins."""
    parts = [
        f"""with sizes as (
  select doc_id as id, source, case when source is null then '-' else '+' || source end as k,
    coalesce(len(regexp_extract_all(text, '[^\\x20\\x09-\\x0D]+')), 0)::bigint as size,
    ((('0x' || substr(md5(coalesce(doc_id::varchar, '') || ':17'), 1, 13))::bigint)::double + 0.5) / {float(2**52)!r}::double as u
  from documents),
totals as (select k, source, sum(size)::bigint as source_size from sizes group by k, source),
weighted as (select *, [5, 2, 1][((row_number() over (order by source asc nulls last) - 1) % 3 + 1)::int] as weight from totals),
ranked as (select *, (sum(source_size) over ())::bigint as total,
    (sum(weight) over () - coalesce(sum(weight) over w, 0))::bigint as weight_left, coalesce(sum(source_size) over w, 0)::bigint as words_before
  from weighted window w as (order by source_size * 3.0::double / weight, source asc nulls last rows between unbounded preceding and 1 preceding)),
levels as (select *, (total - words_before * 3.0::double) / weight_left as level from ranked),
shared as (select max(level) as level from levels where level < source_size * 3.0::double / weight),
targets as (select k, source, source_size, case when l.level >= source_size * 3.0::double / weight then source_size * 3.0::double else weight * s.level end as target
  from levels l, shared s),
base as (select *, case when source_size > 0 then floor(target / source_size) else 0 end::bigint as copies from targets),
rest as (select *, target - copies * source_size as words_left from base),
counted as (select k, size, count(*) as n from sizes where size > 0 group by k, size),
steps as (select c.k, c.size, r.words_left, (r.source_size - sum(c.size * c.n) over w)::bigint as above, (sum(c.size * c.size * c.n) over w)::double as squares
  from counted c join rest r on c.k = r.k where r.words_left > 0 window w as (partition by c.k order by c.size)),
scales as (select k, max_by(squares / (words_left - above), size) as scale, max_by(words_left - above, size) as room
  from steps where size * (words_left - above) < squares group by k),
state0 as (select s.id, s.k, s.size, coalesce(c.room, 0) as room, s.size > 0 and coalesce(s.size >= c.scale, false) as sure, false as chosen,
    case when s.size > 0 and s.size < c.scale then s.u / (1.0::double - s.u) * ((c.scale - s.size) / s.size) end as rnk
  from sizes s left join scales c on s.k = c.k)"""
    ]
    for k in range(1, PASSES + 1):
        parts.append(
            f"""free{k} as (select *, sum(size) over (partition by k order by rnk, id)::bigint as upto from state{k - 1} where not chosen and size <= room and rnk is not null),
cut{k} as (select k, max(upto) as got, max(row(rnk, id)) as cut from free{k} where upto <= room group by k),
state{k} as (select s.id, s.k, s.size, s.room - coalesce(c.got, 0) as room, s.sure,
    s.chosen or (s.size <= s.room and s.rnk is not null and c.cut is not null and row(s.rnk, s.id) <= c.cut) as chosen, s.rnk
  from state{k - 1} s left join cut{k} c on s.k = c.k)"""
        )
    return ",\n".join(parts) + f"""
select s.id as doc_id, s.size, r.source_size, r.target, ((r.copies + s.sure::bigint + s.chosen::bigint) * s.size)::bigint as taken
from state{PASSES} s join rest r on s.k = r.k"""
