"""Secret scans: expressions propose candidates; how many owners, and repositories of theirs, share a candidate tells
copied examples from live-looking credentials of one owner.

A repository is named by its owner and its own key (two owners' repositories of one name are two). For the table of
documents the owner is the source, and a document is a repository of its own.

DataFrame functions only. Null or empty text has no candidate; a null owner counts as one owner of its own, a null
repository as one of its owner's; repeated rows keep their own result; extra columns pass through, one named as an
output is replaced; an empty table gives an empty result.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from .shared import cut_spans, materialise, regex_spans

#: The expressions of the contract (the added kinds are ours). A minimum length replaces the filter
#: on whole runs where both give the same matches; `assign` keeps its filter, since a short value still consumes.
ASSIGN = r"""(?i:password|passwd|secret|token|api_?key)["']?\x20*[:=]\x20*["']?([A-Za-z0-9+/_.=-]++)"""
ACCESS = r"AKIA[A-Z0-9]{16,}+"
HEX = r"[0-9a-f]{24,}+"
JWT = r"eyJ[A-Za-z0-9_-]{8,}+\.eyJ[A-Za-z0-9_-]{8,}+\.[A-Za-z0-9_-]{8,}+"
KEYBLOCK = r"-----BEGIN [A-Z ]{0,20}PRIVATE KEY-----"
FORGE = r"gh[pousr]_[A-Za-z0-9]{36,}+"
PATTERNS = {"assign": ASSIGN, "access": ACCESS, "hex": HEX, "jwt": JWT, "keyblock": KEYBLOCK, "forge": FORGE}
BASE_KINDS = ("assign", "access", "hex")
#: A candidate found with so many distinct owners, or more, is a copied example.
EXAMPLE_OWNERS = 3
#: Most rows of the broadcast of frequent hashes.
HOT = 10_000
PLACEHOLDER = r"(?i)example|changeme|dummy|placeholder|your[_-]|xxxx|^(.)\1*$"


def _candidates(text: Column, rank: int, kind: str) -> Column:
    def shaped(x: Column) -> Column:
        value = F.regexp_extract(x["m"], ASSIGN, 1) if kind == "assign" else x["m"]
        return F.struct(x["s"].alias("s"), F.lit(rank).alias("rank"), x["e"].alias("e"), F.lit(kind).alias("kind"), value.alias("value"))

    found = F.transform(regex_spans(text, PATTERNS[kind]), shaped)
    return F.filter(found, lambda x: F.length(x["value"]) >= 6) if kind == "assign" else found


def find_secrets(df: DataFrame, text: str = "text", out: str = "secrets") -> DataFrame:
    """Add ``out``: array<struct<s, rank, e, kind, value>>, by start, then kind as listed (code points, end exclusive)."""
    body = F.coalesce(F.col(text), F.lit(""))
    return df.withColumn(out, F.array_sort(F.concat(*[_candidates(body, i, k) for i, k in enumerate(PATTERNS)])))


def ownership(candidates: DataFrame) -> DataFrame:
    """Rows (hash, owner, repo) -> per hash: distinct owners, distinct repositories, occurrences. Every grouping combines
    before it shuffles, so a candidate held by a third of all rows reaches no task as a group."""
    by_repo = candidates.groupBy("hash", "owner", "repo").agg(F.count("*").alias("seen"))
    by_owner = by_repo.groupBy("hash", "owner").agg(F.count("*").alias("repos"), F.sum("seen").alias("seen"))
    return by_owner.groupBy("hash").agg(F.count("*").alias("owners"), F.sum("repos").alias("repos"), F.sum("seen").alias("seen"))


def _hashes(spans: Column) -> Column:
    return F.transform(spans, lambda x: F.unhex(F.md5(F.concat_ws(":", x["kind"], x["value"]).cast("binary"))))


def _judged(found: DataFrame) -> DataFrame:
    """rid, n_live, n_example, max_owners, max_repos, live (hashes of the live candidates) for the rows that have candidates.

    At most ``HOT`` hashes can make up a share of 1 / ``HOT`` of all candidates each: these meet their rows by a broadcast of
    that bound, so that no hash of many rows is a group of the join by hash that the others go through.
    """
    each = found.where(F.size("hashes") > 0).select("rid", F.coalesce("owner", F.lit("")).alias("owner"), F.coalesce("repo", F.lit("")).alias("repo"), F.explode(F.arrays_zip("hashes", "suspect")).alias("c")).select("rid", "owner", "repo", F.col("c.hashes").alias("hash"), F.col("c.suspect").alias("suspect"))
    known = materialise(ownership(each), "owners")
    total = known.agg(F.sum("seen")).first()[0] or 0
    hot = F.broadcast(known.where(F.col("seen") * HOT >= total))
    slim = each.select("rid", "hash", "suspect")
    judged = slim.join(hot, "hash").unionByName(slim.join(hot.select("hash"), "hash", "left_anti").join(known.where(F.col("seen") * HOT < total), "hash"))
    live = (F.col("owners") < EXAMPLE_OWNERS) & F.col("suspect")
    return judged.groupBy("rid").agg(F.sum(live.cast("long")).alias("n_live"), F.sum((~live).cast("long")).alias("n_example"), F.max("owners").alias("max_owners"), F.max("repos").alias("max_repos"), F.collect_set(F.when(live, F.col("hash"))).alias("live"))


def _found(docs: DataFrame, owner: str, repo: str, text: str = "text") -> DataFrame:
    """The table with secrets, their hashes, whether each looks real, and a row number that keeps repeated ids apart."""
    found = find_secrets(docs.withColumns({"owner": F.col(owner).cast("string"), "repo": F.col(repo).cast("string")}), text)
    return found.withColumn("hashes", _hashes(F.col("secrets"))).withColumn("suspect", F.transform("secrets", lambda x: ~x["value"].rlike(PLACEHOLDER))).withColumn("rid", F.monotonically_increasing_id())


def scan(docs: DataFrame, key: list[str], owner: str = "source", repo: str = "doc_id") -> DataFrame:
    """``key`` columns plus secrets, n_live, n_example, max_owners, max_repos: one row per input row, judged over the whole
    table. The text is read once; candidates are written in the shared folder."""
    held = [F.col(c).alias(f"k_{c}") for c in key]
    slim = docs.select(*held, F.col(owner).alias("by"), F.col(repo).alias("within"), F.col("text").alias("text"))
    found = materialise(_found(slim, "by", "within").select(*[f"k_{c}" for c in key], "owner", "repo", "secrets", "hashes", "suspect", "rid"), "secrets")
    zero = lambda c: F.coalesce(c, F.lit(0)).cast("long").alias(c)
    return found.join(_judged(found), "rid", "left").select(*[F.col(f"k_{c}").alias(c) for c in key], "secrets", zero("n_live"), zero("n_example"), zero("max_owners"), zero("max_repos"))


def redact_live(docs: DataFrame, owner: str = "source", repo: str = "doc_id") -> DataFrame:
    """The same rows and columns; live-looking credentials are replaced by their kind in angle brackets, and n_chars is
    renewed in the rows where one was.

    Rows without a candidate pass through without a join."""
    names, text = docs.columns, F.col("d_text")
    found = materialise(_found(docs.select(*[F.col(c).alias(f"d_{c}") for c in names]), f"d_{owner}", f"d_{repo}", "d_text"), "secrets")
    plain = found.where(F.size("secrets") == 0).select(*[F.col(f"d_{c}").alias(c) for c in names])
    held = found.where(F.size("secrets") > 0).join(_judged(found), "rid", "left")
    marked = F.filter(F.arrays_zip("secrets", "hashes"), lambda x: F.array_contains("live", x["hashes"]))

    fresh = held.withColumn("clean", F.when(F.col("n_live") > 0, cut_spans(text, F.transform(marked, lambda x: x["secrets"]))).otherwise(text))
    swap = {"text": F.col("clean")}
    if "n_chars" in names:
        swap["n_chars"] = F.when(F.col("n_live") > 0, F.length("clean").cast(docs.schema["n_chars"].dataType)).otherwise(F.col("d_n_chars"))
    changed = fresh.select(*[swap.get(c, F.col(f"d_{c}")).alias(c) for c in names])
    return plain.unionByName(changed)


def span_text(spans: Column) -> Column:
    return F.array_join(F.transform(spans, lambda x: F.concat_ws(":", x["kind"], x["s"].cast("string"), x["e"].cast("string"))), ",")


def digest(docs: DataFrame) -> DataFrame:
    """Per document: counts of the base kinds, the hash of the base spans, all spans as text, live and copied candidates."""
    out = scan(docs, ["doc_id"])
    count = lambda k: F.size(F.filter("secrets", lambda x: x["kind"] == k)).cast("long").alias(f"n_{k}")
    base = F.filter("secrets", lambda x: x["kind"].isin(*BASE_KINDS))
    return out.select("doc_id", *[count(k) for k in BASE_KINDS], F.sha2(span_text(base).cast("binary"), 256).alias("base_sha256"), span_text(F.col("secrets")).alias("spans"), "n_live", "n_example", "max_owners", "max_repos")
