"""Secret scans with corpus-wide ownership frequency, in DataFrame functions only.

Every text is scanned for three base kinds and for further candidate kinds. A value's hash is counted
over the whole corpus by distinct repositories and distinct owners: a value of ``widely`` owners or more, or
of ``spread`` repositories or more even if they have one owner, is a copied example; any other is
owner-specific and live-looking. Base spans always stay; spans of the further kinds are added where their
value is live-looking; ``live_spans`` lists what is live-looking, of all kinds. On ``documents``, the source is
the owner and (source, lang) the repository.

A span's place is found without user code: the pieces between matches (``split``) and the matches
(``regexp_extract_all``) alternate, so running lengths give starts and ends in code points.

Defined results: a null text is the empty text and has no spans; null owners and repositories count as
one owner and one repository of their own; repeated rows repeat their result; an empty table gives no rows;
other columns aren't read, whatever their names.
"""

from __future__ import annotations

from dataclasses import dataclass

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from .storage import kept


@dataclass(frozen=True)
class Kind:
    """``least`` is the fewest code points of group ``group``; all ``needs`` are found in it; ``base`` spans stay whatever their ownership."""

    name: str
    pattern: str
    group: int
    least: int
    base: bool
    needs: tuple[str, ...] = ()


# fixed values: the kinds in the order in which spans of one start are listed
KINDS = (
    Kind("assign", r"""([Pp][Aa][Ss][Ss][Ww][Oo][Rr][Dd]|[Pp][Aa][Ss][Ss][Ww][Dd]|[Ss][Ee][Cc][Rr][Ee][Tt]|[Tt][Oo][Kk][Ee][Nn]|[Aa][Pp][Ii]_?[Kk][Ee][Yy])["']?\x20*[:=]\x20*["']?([A-Za-z0-9+/_.=-]+)""", 2, 12, True),
    Kind("access", r"(AKIA[A-Z0-9]{14,})", 1, 18, True),
    Kind("hex", r"([0-9a-f]{16,})", 1, 16, True),
    Kind("bearer", r"[Bb]earer\x20+([A-Za-z0-9._~+/=-]{20,})", 1, 20, False),
    Kind("url", r"://[^\x20\x09-\x0D/:@]+:([^\x20\x09-\x0D/@]{6,})@", 1, 6, False),
    Kind("mixed", r"([A-Za-z0-9_-]{24,})", 1, 24, False, ("[0-9][^0-9]*[0-9][^0-9]*[0-9][^0-9]*[0-9]", "[A-Z][^A-Z]*[A-Z]", "[a-z][^a-z]*[a-z]")),
)
WIDELY = 3
SPREAD = 5
_PART = 256
_STEP = "struct<size: int, gap: int, value: string>"
_SPAN = "struct<start: int, rank: int, kind: string, end: int, value: string>"


def _placing(rank: int, k: Kind):
    """The step of the walk along the pieces and matches of one kind."""

    def step(acc: Column, x: Column) -> Column:
        begin = acc["at"] + x["gap"]
        span = F.struct(begin.alias("start"), F.lit(rank).alias("rank"), F.lit(k.name).alias("kind"), (begin + x["size"]).alias("end"), x["value"].alias("value"))
        longer = F.array_append(acc["out"], span.cast(_SPAN))
        good = F.length(x["value"]) >= k.least
        for needed in k.needs:
            good = good & x["value"].rlike(needed)
        return F.struct((begin + x["size"]).alias("at"), F.when(good, longer).otherwise(acc["out"]).alias("out"))

    return step


def _parts(steps: Column) -> Column:
    """The steps in lists of at most ``_PART``."""
    cut = F.transform(F.sequence(F.lit(0), F.floor((F.size(steps) - 1) / _PART).cast("int")), lambda i: F.slice(steps, i * _PART + 1, F.lit(_PART)))
    return F.when(F.size(steps) > 0, cut).otherwise(F.array().cast(f"array<array<{_STEP}>>"))


def _walked(parts: Column, rank: int, k: Kind) -> Column:
    """Spans of the matches in ``parts``, lists of at most ``_PART``; each part is walked from its own start, so work stays near linear."""
    length = lambda part: F.aggregate(part, F.lit(0), lambda acc, x: acc + x["gap"] + x["size"])
    empty = F.struct(F.lit(0).alias("at"), F.array().cast("array<int>").alias("out"))
    begins = F.aggregate(parts, empty, lambda acc, part: F.struct((acc["at"] + length(part)).alias("at"), F.array_append(acc["out"], acc["at"]).alias("out")), lambda acc: acc["out"])
    none = F.array().cast(f"array<{_SPAN}>")
    return F.flatten(F.zip_with(parts, begins, lambda part, at: F.aggregate(part, F.struct(at.alias("at"), none.alias("out")), _placing(rank, k), lambda acc: acc["out"])))


def with_spans(docs: DataFrame, text: Column, kinds: tuple[Kind, ...] = KINDS, name: str = "spans") -> DataFrame:
    """``docs`` with the column ``name``: all spans in order, as structs of start, rank, kind, end and value."""
    found = docs.withColumn("_text", F.coalesce(text.cast("string"), F.lit("")))
    for k in kinds:
        pattern = F.lit(k.pattern)
        found = found.withColumn(f"_m_{k.name}", F.regexp_extract_all("_text", pattern, F.lit(0)))
    for k in kinds:
        some = F.size(f"_m_{k.name}") > 0
        empty = F.array().cast("array<string>")
        found = found.withColumn(f"_p_{k.name}", F.when(some, F.split("_text", k.pattern, -1)).otherwise(empty))
        found = found.withColumn(f"_v_{k.name}", F.when(some, F.regexp_extract_all("_text", F.lit(k.pattern), F.lit(k.group))).otherwise(empty))
    for k in kinds:
        m, p, v = f"_m_{k.name}", f"_p_{k.name}", f"_v_{k.name}"
        steps = F.zip_with(F.col(m), F.zip_with(F.slice(p, 1, F.size(m)), F.col(v), lambda a, b: F.struct(F.length(a).alias("gap"), b.alias("value"))), lambda a, b: F.struct(F.length(a).alias("size"), b["gap"].alias("gap"), b["value"].alias("value")))
        found = found.withColumn(f"_s_{k.name}", steps)
    for k in kinds:
        found = found.withColumn(f"_q_{k.name}", _parts(F.col(f"_s_{k.name}")))
    lists = [F.when(F.size(f"_q_{k.name}") > 0, _walked(F.col(f"_q_{k.name}"), rank, k)).otherwise(F.array().cast(f"array<{_SPAN}>")) for rank, k in enumerate(kinds)]
    found = found.withColumn(name, F.array_sort(F.concat(*lists)))
    return found.drop("_text", *(f"_{c}_{k.name}" for c in "mpvsq" for k in kinds))


def ownership(candidates: DataFrame) -> DataFrame:
    """(hash, n_owners, n_repos, n_uses) over rows (hash, owner, repo). Uses are added up before owners are counted,
    so a value that fills the corpus is partly aggregated on every executor first."""
    by_repo = candidates.groupBy("hash", "owner", "repo").agg(F.count("*").alias("uses"))
    by_owner = by_repo.groupBy("hash", "owner").agg(F.count("*").alias("repos"), F.sum("uses").alias("uses"))
    return by_owner.groupBy("hash").agg(F.count("*").alias("n_owners"), F.sum("repos").alias("n_repos"), F.sum("uses").alias("n_uses"))


def _listed(spans: Column) -> Column:
    return F.array_join(F.transform(spans, lambda s: F.concat_ws(":", s["kind"], s["start"].cast("string"), s["end"].cast("string"))), ",")


def _owned(rows: DataFrame, owner: Column, repo: Column) -> DataFrame:
    return rows.withColumn("_owner", F.sha2(F.coalesce(F.concat(F.lit("="), owner.cast("string")), F.lit("-")), 256)).withColumn("_repo", F.sha2(F.coalesce(repo.cast("string"), F.lit("-")), 256))


def _repo(docs: DataFrame, owner: str, repo: tuple[str, ...]) -> tuple[Column, Column]:
    own = F.col(owner) if owner in docs.columns else F.lit(None).cast("string")
    parts = [F.coalesce(F.concat(F.lit("="), F.col(c).cast("string")), F.lit("-")) for c in repo if c in docs.columns]
    return own, F.concat_ws("\x00", *parts) if parts else F.lit(None).cast("string")


def is_copied(widely: int, spread: int) -> Column:
    """The verdict on a value from its row of ``ownership``."""
    return (F.col("n_owners") >= widely) | (F.col("n_repos") >= spread)


def _verdicts(rows: DataFrame, widely: int, spread: int) -> DataFrame:
    """(uid, kept_spans, live_spans, n_live, n_copied) of the rows with spans; ``kept_spans`` leaves out further kinds that are copied,
    ``live_spans`` all kinds that are."""
    each = rows.where(F.size("spans") > 0).select("uid", "_owner", "_repo", F.explode("spans").alias("span"))
    each = each.withColumn("hash", F.sha2(F.col("span.value"), 256))
    counts = ownership(each.select("hash", F.col("_owner").alias("owner"), F.col("_repo").alias("repo")))
    judged = each.join(counts.select("hash", is_copied(widely, spread).alias("copied")), "hash")
    base = F.col("span.kind").isin([k.name for k in KINDS if k.base])
    sorted_list = lambda condition: F.array_sort(F.collect_list(F.when(condition, F.col("span"))))
    return judged.groupBy("uid").agg(sorted_list(base | ~F.col("copied")).alias("kept_spans"), sorted_list(~F.col("copied")).alias("live_spans"), F.sum((~F.col("copied")).cast("long")).alias("n_live"), F.sum(F.col("copied").cast("long")).alias("n_copied"))


def secret_spans(docs: DataFrame, widely: int = WIDELY, spread: int = SPREAD, id_col: str = "doc_id", text: str = "text", owner: str = "source", repo: tuple[str, ...] = ("source", "lang")) -> DataFrame:
    """doc_id, n_assign, n_access, n_hex, base_sha256, spans, n_live, n_copied and live_spans of each row."""
    asked = docs.select(F.col(id_col).alias("doc_id"), F.col(text).alias("_raw"), *(a.alias(b) for a, b in zip(_repo(docs, owner, repo), ("_own", "_rep"), strict=True)))
    rows = _owned(with_spans(asked, F.col("_raw")), F.col("_own"), F.col("_rep")).select("doc_id", "_owner", "_repo", "spans")
    rows = kept(rows.withColumn("uid", F.monotonically_increasing_id()))  # written, so the ids hold in every reading
    found = rows.select("doc_id", "uid", "spans").join(_verdicts(rows, widely, spread), "uid", "left")
    of = lambda kind: F.size(F.filter("spans", lambda s: s["kind"] == kind)).cast("long").alias(f"n_{kind}")
    names = [k.name for k in KINDS if k.base]
    base = F.filter("spans", lambda s: s["kind"].isin(names))
    listed = lambda c: _listed(F.coalesce(c, F.array().cast(f"array<{_SPAN}>")))
    return found.select("doc_id", *(of(k) for k in names), F.sha2(_listed(base), 256).alias("base_sha256"), listed("kept_spans").alias("spans"), F.coalesce("n_live", F.lit(0)).cast("long").alias("n_live"), F.coalesce("n_copied", F.lit(0)).cast("long").alias("n_copied"), listed("live_spans").alias("live_spans"))


def redacted(text: Column, spans: Column, mark: str = "[SECRET]") -> Column:
    """The text with every span replaced by the mark; overlapping spans become one mark."""
    start = F.struct(F.lit(0).alias("at"), F.array().cast("array<string>").alias("out"))

    def step(acc: Column, s: Column) -> Column:
        fresh = s["start"] >= acc["at"]
        out = F.when(fresh, F.array_append(acc["out"], F.substring(text, acc["at"] + 1, s["start"] - acc["at"]))).otherwise(acc["out"])
        return F.struct(F.greatest(acc["at"], s["end"]).alias("at"), out.alias("out"))

    return F.aggregate(spans, start, step, lambda acc: F.array_join(F.array_append(acc["out"], F.substring(text, acc["at"] + 1, F.length(text))), mark))


def without_secrets(docs: DataFrame, widely: int = WIDELY, spread: int = SPREAD, text: str = "text", owner: str = "source", repo: tuple[str, ...] = ("source", "lang"), mark: str = "[SECRET]") -> DataFrame:
    """The rows of ``docs``, all columns, with secret spans replaced in the text (and n_chars following it); clean rows are unchanged."""
    columns = docs.columns
    safe = docs.select(*(F.col(c).alias(f"c{i}") for i, c in enumerate(columns)))  # own names can't clash with those used here
    place = {c: f"c{i}" for i, c in enumerate(columns)}
    own = F.col(place[owner]) if owner in place else F.lit(None).cast("string")
    parts = [F.coalesce(F.concat(F.lit("="), F.col(place[c]).cast("string")), F.lit("-")) for c in repo if c in place]
    rows = _owned(with_spans(safe, F.col(place[text])), own, F.concat_ws("\x00", *parts) if parts else F.lit(None).cast("string"))
    rows = kept(rows.withColumn("uid", F.monotonically_increasing_id()))
    clean = rows.where(F.size("spans") == 0).select(*place.values())
    dirty = rows.where(F.size("spans") > 0).join(_verdicts(rows, widely, spread).select("uid", "kept_spans"), "uid")
    dirty = dirty.withColumn(place[text], F.when(F.size("kept_spans") > 0, redacted(F.col(place[text]), F.col("kept_spans"), mark)).otherwise(F.col(place[text])))
    if "n_chars" in place:
        dirty = dirty.withColumn(place["n_chars"], F.length(place[text]).cast(docs.schema["n_chars"].dataType))
    return clean.union(dirty.select(*place.values())).toDF(*columns)
