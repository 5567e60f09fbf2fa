"""Mixing sources to target weights by iterative proportional fitting.

Token weights are summed per cell (source, language, topic). The share of tokens to keep is lowered to what the scarcest value
of a margin allows under its target; then cells are raked, margin after margin, until their sums agree with the target shares,
no cell ever above the tokens that it has. Raked over given weight is the probability with which a cell's documents are sampled,
so no probability needs clipping and expected shares are the targets. Only the first step sees documents; all later ones work on
cells. Built-in functions only.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from gridjoin.llm._common import numbered, picked, place, stored

MARGINS = ("source", "lang", "topic")
POWER = 0.7  # default targets: shares of each margin to this power
ROUNDS, KEEP = 8, 0.7
ROOM = 0.95  # of the share that the scarcest value of a margin allows
TOLERANCE, BLOCKS = 0.002, 6  # largest miss of a target share, and blocks of rounds in which it is to be reached
LESS = 0.7  # of the tokens to keep, from block to block: with fewer to keep, fewer cells are full
FEW_CELLS = 100_000  # cells that may be broadcast; more are joined by shuffle with SALTS copies
SALTS = 16
NONE = "(none)"


def tokens_of(text: Column) -> Column:
    """One more than the spaces and newlines of a text; 0 for null and empty ones."""
    gaps = F.length(text) - F.length(F.replace(F.replace(text, F.lit(" "), F.lit("")), F.lit("\n"), F.lit("")))
    return F.when(F.length(text) > 0, gaps + 1).otherwise(0).cast("long")


def topic_of(text: Column) -> Column:
    """Topic by form: tables, notices, contacts, then prose by length; null and empty texts are empty."""
    return (
        F.when(text.isNull() | (F.length(text) == 0), "empty")
        .when(F.instr(text, " | ") > 0, "table")
        .when((F.instr(text, "icensed under") > 0) | (F.instr(text, "License") > 0), "notice")
        .when(F.instr(text, "@") > 0, "contact")
        .when(F.length(text) < 1000, "short")
        .when(F.length(text) >= 8000, "long")
        .otherwise("prose")
    )


def _dealt(doc_id: Column) -> Column:
    """A number in [0, 1) that depends on the id alone; a null id counts as 0. Integer arithmetic, alike in SQL elsewhere."""
    first = F.pmod(F.pmod(F.coalesce(doc_id, F.lit(0)), F.lit(2147483647)) * 48271 + 11, F.lit(2147483647))
    second = F.pmod(first * 69621 + 7, F.lit(2147483647))
    return F.pmod(second, F.lit(1000003)) / F.lit(1000003.0)


def rake(cells: DataFrame, targets: dict[str, dict[str, float]] | None = None, rounds: int = ROUNDS, power: float = POWER, keep: float = KEEP) -> DataFrame:
    """cells(source, lang, topic, tokens) -> with a column raked, at most tokens, whose shares by margin approach the targets.

    targets names shares for values of a margin (they are scaled to one; values without a share get none); a margin without
    targets gets its own shares to the given power; the shares asked for stand in t_<margin>. The sum is `keep` of all tokens,
    or ROOM times what the scarcest value of a margin allows if that is less; while full cells keep a share more than TOLERANCE
    away from its target, it is lowered and raking goes on. Targets that contradict each other, or name values without cells,
    are approached only (see achieved()). Cells have been summed, so a margin's window holds distinct cells only.
    """
    total, rows = cells.agg(F.coalesce(F.sum("tokens"), F.lit(0)).cast("double"), F.count("*")).first()
    whole = (lambda df: df.coalesce(1)) if rows <= FEW_CELLS else (lambda df: df)  # few cells are raked in one task, without shuffles
    if not total:
        return cells.withColumns({"raked": F.lit(0.0)} | {f"t_{m}": F.lit(0.0) for m in MARGINS})
    out = whole(cells)
    for m in MARGINS:
        over = Window.partitionBy(m)
        if targets and m in targets:
            scale = sum(targets[m].values()) or 1.0
            pairs = [x for k, v in sorted(targets[m].items()) for x in (F.lit(k), F.lit(float(v) / scale))]
            share = F.coalesce(F.element_at(F.create_map(*pairs), F.col(m)), F.lit(0.0))
        else:
            norm = cells.groupBy(m).agg(F.pow(F.sum("tokens").cast("double") / total, F.lit(power)).alias("s")).agg(F.sum("s")).first()[0]
            share = F.pow(F.sum("tokens").over(over).cast("double") / total, F.lit(power)) / norm
        out = out.withColumn(f"t_{m}", share).withColumn(f"r_{m}", F.try_divide(F.sum("tokens").over(over).cast("double") / total, F.col(f"t_{m}")))
    out = stored(out)
    bound = out.agg(F.least(*(F.min(F.when(F.col(f"t_{m}") > 0, F.col(f"r_{m}"))) for m in MARGINS))).first()[0]
    kept = min(keep, ROOM * bound) if bound is not None else keep
    out = whole(out).withColumn("raked", F.col("tokens").cast("double") * kept)
    for block in range(BLOCKS):
        for _ in range(rounds):
            for m in MARGINS:
                sums = F.sum("raked").over(Window.partitionBy(m))
                out = out.withColumn("raked", F.when(sums > 0, F.least(F.col("tokens").cast("double"), F.col("raked") * (F.col(f"t_{m}") * (kept * total)) / sums)).otherwise(0.0))
        out = stored(out)
        if block == BLOCKS - 1 or miss(out) <= TOLERANCE:
            break
        kept *= LESS
        out = whole(out)
    return out.drop(*(f"r_{m}" for m in MARGINS))


def miss(raked: DataFrame) -> float:
    """Largest distance of a value's raked share from its target share t_<margin>, of values that have cells."""
    sums = [F.struct(F.lit(m).alias("margin"), F.col(m).alias("value"), F.col(f"t_{m}").alias("t")) for m in MARGINS]
    shares = raked.select(F.explode(F.array(*sums)).alias("at"), "raked").groupBy("at").agg(F.sum("raked").alias("raked"))
    share = F.col("raked") / F.sum("raked").over(Window.partitionBy("at.margin"))
    return shares.select(F.abs(share - F.col("at.t")).alias("d")).agg(F.coalesce(F.max("d"), F.lit(0.0))).first()[0]


def probabilities(cells: DataFrame, targets: dict | None = None, keep: float = KEEP) -> DataFrame:
    """cells with raked and the probability (6 decimals) at which their documents are sampled; cells without tokens have 1."""
    raked = rake(cells, targets, keep=keep)
    return raked.withColumn("probability", F.round(F.when(F.col("tokens") > 0, F.col("raked") / F.col("tokens")).otherwise(1.0), 6))


def achieved(chances: DataFrame) -> DataFrame:
    """probabilities() -> margin, value, given, target, expected: shares of tokens before, as asked for, and after sampling."""
    at = [F.struct(F.lit(m).alias("margin"), F.col(m).alias("value"), F.col(f"t_{m}").alias("target")) for m in MARGINS]
    sums = chances.select(F.explode(F.array(*at)).alias("at"), "tokens", (F.col("tokens") * F.col("probability")).alias("kept")).groupBy("at").agg(F.sum("tokens").alias("given"), F.sum("kept").alias("expected"))
    over = Window.partitionBy("at.margin")
    return sums.select("at.margin", "at.value", (F.col("given") / F.sum("given").over(over)).alias("given"), "at.target", (F.col("expected") / F.sum("expected").over(over)).alias("expected"))


def mixed(docs: DataFrame, targets: dict | None = None, keep: float = KEEP) -> DataFrame:
    """docs(doc_id, text, source, lang, ...) -> one row for each row: doc_id, source, lang, topic, tokens, probability, kept.

    A null source or language is the value (none); null and empty texts have no tokens and topic empty, and are kept if nothing
    else shares their cell. Rows of one id share the draw, so repeated rows are kept or left together; other columns are
    ignored; an empty table gives no rows.
    """
    return _with_draw(picked(docs, doc_id="long", text="string", source="string", lang="string"), targets, keep).select("doc_id", "source", "lang", "topic", "tokens", "probability", "kept")


def sampled(docs: DataFrame, targets: dict | None = None, keep: float = KEEP) -> DataFrame:
    """The rows of docs, all columns, that mixed() keeps."""
    flat = numbered(docs)
    packed = flat.select(F.struct(*flat.columns).alias("row"), *(F.col(place(docs, c)).alias(c) for c in ("doc_id", "text", "source", "lang")))
    return _with_draw(packed, targets, keep).where("kept").select("row.*").toDF(*docs.columns)


def _with_draw(docs: DataFrame, targets: dict | None, keep: float) -> DataFrame:
    text = F.col("text").cast("string")
    marked = docs.withColumns({"doc_id": F.col("doc_id").cast("long"), "source": F.coalesce(F.col("source").cast("string"), F.lit(NONE)), "lang": F.coalesce(F.col("lang").cast("string"), F.lit(NONE)), "topic": topic_of(text), "tokens": tokens_of(text)}).drop("text")
    cells = stored(marked.groupBy(*MARGINS).agg(F.sum("tokens").alias("tokens")))
    chances = stored(probabilities(cells, targets, keep).select(*MARGINS, "probability"))
    if chances.count() <= FEW_CELLS:
        joined = marked.join(F.broadcast(chances), list(MARGINS))
    else:
        salt = F.pmod(F.xxhash64("doc_id"), F.lit(SALTS)).cast("int")
        copies = chances.withColumn("salt", F.explode(F.sequence(F.lit(0), F.lit(SALTS - 1))))
        joined = marked.withColumn("salt", salt).join(copies, [*MARGINS, "salt"]).drop("salt")
    return joined.withColumn("kept", _dealt(F.col("doc_id")) < F.col("probability"))


def oracle() -> str:
    """DuckDB SQL for mixed() with default targets over documents: the first block of raking steps written out."""
    steps = [
        f"""marked AS (SELECT doc_id, coalesce(source, '{NONE}') AS source, coalesce(lang, '{NONE}') AS lang,
  CASE WHEN text IS NULL OR length(text) = 0 THEN 'empty' WHEN contains(text, ' | ') THEN 'table' WHEN contains(text, 'icensed under') OR contains(text, 'License') THEN 'notice'
    WHEN contains(text, '@') THEN 'contact' WHEN length(text) < 1000 THEN 'short' WHEN length(text) >= 8000 THEN 'long' ELSE 'prose' END AS topic,
  CAST(CASE WHEN length(text) > 0 THEN length(text) - length(replace(replace(text, ' ', ''), chr(10), '')) + 1 ELSE 0 END AS BIGINT) AS tokens FROM documents)""",
        "cells AS (SELECT source, lang, topic, CAST(sum(tokens) AS BIGINT) AS tokens FROM marked GROUP BY source, lang, topic)",
        "total AS (SELECT CAST(sum(tokens) AS DOUBLE) AS w FROM cells)",
    ]
    for m in MARGINS:
        steps.append(f"s_{m} AS (SELECT {m}, pow(CAST(sum(tokens) AS DOUBLE) / any_value(w), {POWER}) AS s FROM cells, total GROUP BY {m})")
        steps.append(f"t_{m} AS (SELECT {m}, s / (SELECT sum(s) FROM s_{m}) AS t, (SELECT CAST(sum(tokens) AS DOUBLE) FROM cells c WHERE c.{m} = s_{m}.{m}) / (SELECT w FROM total) / nullif(s / (SELECT sum(s) FROM s_{m}), 0) AS r FROM s_{m})")
    steps.append("kept AS (SELECT least(" + str(KEEP) + ", " + str(ROOM) + " * least(" + ", ".join(f"(SELECT min(r) FROM t_{m})" for m in MARGINS) + ")) AS k)")
    joins = " ".join(f"JOIN t_{m} USING ({m})" for m in MARGINS)
    steps.append(f"r0 AS (SELECT cells.*, CAST(tokens AS DOUBLE) * k AS raked, {', '.join(f't_{m}.t * (k * w) AS t_{m}' for m in MARGINS)} FROM cells {joins}, kept, total)")
    n = 0
    for _ in range(ROUNDS):
        for m in MARGINS:
            n += 1
            steps.append(f"r{n} AS MATERIALIZED (SELECT source, lang, topic, tokens, t_source, t_lang, t_topic, CASE WHEN sum(raked) OVER (PARTITION BY {m}) > 0 THEN least(CAST(tokens AS DOUBLE), raked * t_{m} / sum(raked) OVER (PARTITION BY {m})) ELSE 0.0 END AS raked FROM r{n - 1})")
    steps.append(f"chances AS (SELECT source, lang, topic, round(CASE WHEN tokens > 0 THEN raked / tokens ELSE 1.0 END, 6) AS probability FROM r{n})")
    first = "((((coalesce(doc_id, 0) % 2147483647) + 2147483647) % 2147483647) * 48271 + 11) % 2147483647"
    draw = f"CAST((({first}) * 69621 + 7) % 2147483647 % 1000003 AS DOUBLE) / 1000003.0"
    return "WITH " + ",\n".join(steps) + f"\nSELECT doc_id, source, lang, topic, tokens, probability, ({draw}) < probability AS kept FROM marked JOIN chances USING (source, lang, topic)"
