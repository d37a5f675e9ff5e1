"""Secret scans with corpus-wide ownership of the candidates; DataFrame functions only."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from .common import Scratch, join_groups

# The patterns of the kinds. The first group of `assign` is the keyword, its second the value.
_LETTERS = lambda word: "".join(f"[{c.upper()}{c}]" if c.isalpha() else c for c in word)
KEYWORDS = "|".join([*map(_LETTERS, ("password", "passwd", "secret", "token")), _LETTERS("api") + "_?" + _LETTERS("key")])
PATTERNS = {
    "assign": rf"""({KEYWORDS})["']?\x20*[:=]\x20*["']?([A-Za-z0-9+/_.=-]+)""",
    "access": r"AKIA[A-Z0-9]+",
    "hex": r"[0-9a-f]+",
    "opaque": r"[A-Za-z0-9+/_-]+",
}
#: Least lengths: of the value for assign, of the match otherwise.
LEAST = {"assign": 6, "access": 20, "hex": 24, "opaque": 32}
#: The same in a form that only finds matches of that length. For `assign` a failing match hides what it covers, so it keeps its form.
LONG = {"access": r"AKIA[A-Z0-9]{16,}", "hex": r"[0-9a-f]{24,}", "opaque": r"[A-Za-z0-9+/_-]{32,}"}
KINDS = ("assign", "access", "hex", "opaque")
BASE = KINDS[:3]


def spans(text: Column, kind: str) -> Column:
    """Leftmost non-overlapping matches of a kind: array of (start, end, kind, value), code points, end exclusive.

    The texts between the matches, which a split by the same pattern gives, tell where each match is."""
    pattern = LONG.get(kind, PATTERNS[kind])
    matches = F.regexp_extract_all(text, F.lit(pattern), F.lit(0))
    values = F.regexp_extract_all(text, F.lit(pattern), F.lit(2)) if kind == "assign" else matches
    gaps = F.split(text, pattern, -1)
    rows = F.arrays_zip(matches.alias("m"), values.alias("v"), F.transform(gaps, lambda g: F.length(g)).alias("g"))
    start = F.struct(F.lit(0).cast("int").alias("at"), F.array().cast("array<struct<start:int,end:int,kind:string,value:string>>").alias("out"))

    def step(acc: Column, row: Column) -> Column:
        begin = acc["at"] + F.coalesce(row["g"], F.lit(0))
        end = begin + F.coalesce(F.length(row["m"]), F.lit(0))
        one = F.array(F.struct(begin.alias("start"), end.alias("end"), F.lit(kind).alias("kind"), row["v"].alias("value")))
        ok = row["m"].isNotNull() & (F.length(row["v"]) >= LEAST[kind])
        if kind == "opaque":  # words and numbers are no keys: letters of both cases and digits
            ok = ok & row["v"].rlike("[a-z]") & row["v"].rlike("[A-Z]") & row["v"].rlike("[0-9]")
        return F.struct(end.alias("at"), F.when(ok, F.concat(acc["out"], one)).otherwise(acc["out"]).alias("out"))

    found = F.aggregate(rows, start, step, lambda a: a["out"])
    return F.when(text.rlike(pattern), found).otherwise(start["out"])


def _order(s: Column) -> Column:
    """Spans by start, then kind as listed."""
    rank = lambda x: sum((F.when(x["kind"] == k, i).otherwise(0) for i, k in enumerate(KINDS)), F.lit(0))
    keyed = F.sort_array(F.transform(s, lambda x: F.struct(x["start"].alias("start"), rank(x).alias("rank"), x["end"].alias("end"), x["kind"].alias("kind"), x["value"].alias("value"))))
    return F.transform(keyed, lambda x: F.struct(x["start"].alias("start"), x["end"].alias("end"), x["kind"].alias("kind"), x["value"].alias("value")))


def written(s: Column) -> Column:
    """kind:start:end, comma-joined."""
    return F.array_join(F.transform(s, lambda x: F.concat_ws(":", x["kind"], x["start"].cast("string"), x["end"].cast("string"))), ",")


def scan(docs: DataFrame, extra: list[str] | None = None) -> DataFrame:
    """docs' doc_id, source, lang and extra columns with their candidate spans in order."""
    text = F.coalesce(F.col("text"), F.lit(""))
    found = F.concat(*[spans(F.col("_text"), k) for k in KINDS])
    names = [F.col(c) if c in docs.columns else F.lit(None).cast("string").alias(c) for c in ("doc_id", "source", "lang")]
    return docs.select(*names, *(extra or []), text.alias("_text")).withColumn("found", _order(found)).drop("_text")


def ownership(candidates: DataFrame) -> DataFrame:
    """n_owners, n_repositories and n of each value hash of candidates (hash, owner, repository).

    Equal triples are counted before they are shuffled, so a value that a third of all rows hold is a few rows for each task."""
    triples = candidates.groupBy("hash", "owner", "repository").agg(F.count(F.lit(1)).alias("n"))
    return triples.groupBy("hash").agg(F.countDistinct("owner").alias("n_owners"), F.count(F.lit(1)).alias("n_repositories"), F.sum("n").alias("n"))


def find_secrets(docs: DataFrame, example_owners: int = 3, example_repositories: int = 4, keep: list[str] | None = None, scratch: Scratch | None = None) -> DataFrame:
    """Candidate secrets of every row of docs (doc_id, text, source, lang), with who else holds them.

    The owner of a row is its source and its repository its source and language. A value held by `example_owners` owners or more, or by
    several owners in `example_repositories` repositories or more, is a widely copied example; others, in however many repositories of their one
    owner, look live. Returns doc_id, n_assign, n_access, n_hex, base_sha256, spans, n_opaque, n_live, n_examples
    and spans_found, an array of (start, end, kind, value, owners, repositories, live), besides the columns named in keep. The base kinds always
    stay; the method adds spans of the kind `opaque` (32 or more characters of a key's alphabet with small and capital letters and digits)
    that look live.

    A null or empty text has no spans; a null source or language is one of its own; null ids and repeated rows are rows like others. An
    empty table gives no rows. Columns of docs that clash with the result's are not kept."""
    scratch = scratch or Scratch(docs.sparkSession, "secrets")
    result = ["doc_id", "n_assign", "n_access", "n_hex", "base_sha256", "spans", "n_opaque", "n_live", "n_examples", "spans_found"]
    keep = [c for c in keep or [] if c not in (*result, "source", "lang")]
    rows = scratch.save(scan(docs, keep), "rows")
    rows = rows.withColumn("hashes", F.array_distinct(F.transform("found", lambda x: F.sha2(x["value"], 256))))
    owner, repository = F.coalesce("source", F.lit("")), F.concat_ws("/", F.coalesce("source", F.lit("")), F.coalesce("lang", F.lit("")))
    held = rows.filter(F.size("hashes") > 0).select(owner.alias("owner"), repository.alias("repository"), F.explode("hashes").alias("hash"))
    owned = scratch.save(ownership(held), "ownership")
    # only values of several owners have to be told to the rows: those of one owner look live in any number of its repositories
    shared = owned.filter("n_owners > 1").select("hash", "n_owners", "n_repositories", "n")
    shared = scratch.save(shared, "shared")
    with_any = rows.filter(F.size("hashes") > 0).select(F.xxhash64("doc_id", "found").alias("row"), F.explode("hashes").alias("hash")).distinct()
    told = join_groups(with_any, shared, "hash", "n", F.col("row")).filter("n_owners is not null")
    told = told.groupBy("row").agg(F.map_from_entries(F.collect_list(F.struct("hash", F.struct(F.col("n_owners").alias("owners"), F.col("n_repositories").alias("repositories"))))).alias("owners"))
    none = F.create_map().cast("map<string,struct<owners:bigint,repositories:bigint>>")
    plain, some = rows.filter(F.size("hashes") == 0).withColumn("owners", none), rows.filter(F.size("hashes") > 0).withColumn("row", F.xxhash64("doc_id", "found"))
    some = some.join(told, "row", "left").withColumn("owners", F.coalesce("owners", none)).drop("row")
    rows = plain.unionByName(some)

    def judged(x: Column) -> Column:
        told = F.col("owners")[F.sha2(x["value"], 256)]
        n, m = F.coalesce(told["owners"], F.lit(1).cast("bigint")), told["repositories"]
        copied = (n >= example_owners) | ((n > 1) & (m >= example_repositories))
        return F.struct(x["start"].alias("start"), x["end"].alias("end"), x["kind"].alias("kind"), x["value"].alias("value"), n.alias("owners"), m.alias("repositories"), (~copied).alias("live"))

    count = lambda test: F.size(F.filter("spans_found", lambda x: test(x))).cast("bigint")
    of = lambda kind: lambda x: x["kind"] == kind
    rows = rows.withColumn("spans_found", F.filter(F.transform("found", judged), lambda x: x["kind"].isin(*BASE) | x["live"]))
    base = F.filter("spans_found", lambda x: x["kind"].isin(*BASE))
    return rows.select(
        "doc_id", *[count(of(k)).alias(f"n_{k}") for k in BASE], F.sha2(written(base), 256).alias("base_sha256"), written(F.col("spans_found")).alias("spans"),
        count(of("opaque")).alias("n_opaque"), count(lambda x: x["live"]).alias("n_live"), count(lambda x: ~x["live"]).alias("n_examples"), "spans_found", *keep,
    )


def redact(docs: DataFrame, example_owners: int = 3, example_repositories: int = 4) -> DataFrame:
    """docs with every secret in its text replaced, by `[secret]` where it looks live and `[example-secret]` where it is widely copied.

    Overlapping spans are replaced as one, live if any of them is. n_chars, where there is such a column, is the new length.
    The columns are those of docs. Only texts with spans change; a null text stays null."""
    scratch = Scratch(docs.sparkSession, "redact")
    names = docs.columns
    others = [c for c in names if c != "doc_id"]
    rows = docs.select("doc_id", "text", *[c for c in ("source", "lang") if c in names], F.struct(*others).alias("_row"))
    found = find_secrets(rows, example_owners, example_repositories, ["_row"], scratch)
    text = F.col("_row.text")
    start = F.struct(F.lit(0).cast("int").alias("at"), F.lit(False).alias("live"), F.lit(0).cast("int").alias("end"), F.lit("").alias("out"))

    def step(acc: Column, x: Column) -> Column:
        inside = x["start"] < acc["end"]
        mark = F.when(acc["end"] == 0, "").otherwise(F.when(acc["live"], "[secret]").otherwise("[example-secret]"))
        gap = F.when(acc["end"] == 0, F.substring(text, F.lit(1), x["start"])).otherwise(F.substring(text, acc["end"] + 1, x["start"] - acc["end"]))
        return F.struct(
            acc["at"].alias("at"), F.when(inside, acc["live"] | x["live"]).otherwise(x["live"]).alias("live"), F.when(inside, F.greatest(acc["end"], x["end"])).otherwise(x["end"]).alias("end"),
            F.when(inside, acc["out"]).otherwise(F.concat(acc["out"], mark, gap)).alias("out"),
        )

    last = lambda a: F.concat(a["out"], F.when(a["live"], "[secret]").otherwise("[example-secret]"), F.substring(text, a["end"] + 1, F.length(text)))
    new = F.when(F.size("spans_found") > 0, F.aggregate("spans_found", start, step, last)).otherwise(text)
    out = found.withColumn("_new", new)
    cols = [F.col("doc_id") if c == "doc_id" else F.col("_new").alias("text") if c == "text" else F.length("_new").cast("bigint").alias(c) if c == "n_chars" else F.col(f"_row.{c}").alias(c) for c in names]
    return out.select(*cols)
