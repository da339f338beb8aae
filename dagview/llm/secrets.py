"""Secret scanning with corpus-wide ownership: what many owners carry is a copied example, what one owner has is live.

Per document, base patterns (assign, access, hex) and further key formats give candidate spans. Hashes of their values
are counted over the whole corpus by distinct repository and owner. Base spans always stay; further formats become
spans where few owners share the value.
"""

from __future__ import annotations

import hashlib
import re

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from dagview.llm._common import map_texts, materialize, table

#: Patterns and limits that the result's definition fixes.
ASSIGN = re.compile(r"""(password|passwd|secret|token|api_?key)["']?\x20*[:=]\x20*["']?([A-Za-z0-9+/_.=-]+)""", re.IGNORECASE | re.ASCII)
ACCESS = re.compile(r"AKIA[A-Z0-9]+")
HEX = re.compile(r"[0-9a-f]{24,}")
KINDS = ("assign", "access", "hex", "jwt", "forge", "chat", "pem")
FURTHER = {
    "jwt": ("eyJ", re.compile(r"eyJ[A-Za-z0-9_-]{8,}\.[A-Za-z0-9_-]{8,}\.[A-Za-z0-9_-]{8,}")),
    "forge": ("gh", re.compile(r"gh[pousr]_[A-Za-z0-9]{36,}")),
    "chat": ("xox", re.compile(r"xox[abprs]-[A-Za-z0-9-]{10,}")),
    "pem": ("-----BEGIN", re.compile(r"-----BEGIN [A-Z ]*PRIVATE KEY-----[A-Za-z0-9+/=\s]+-----END [A-Z ]*PRIVATE KEY-----")),
}
_HEXBYTE = np.zeros(256, bool)
_HEXBYTE[[*b"0123456789abcdef"]] = True


def long_hex_run(text: str) -> bool:
    stops = np.flatnonzero(~_HEXBYTE[np.frombuffer(f"\n{text}\n".encode(), np.uint8)])
    return bool((np.diff(stops) > 24).any())


def base_spans(text: str) -> list[tuple[str, int, int, str]]:
    """(kind, start, end, value) of the base patterns, ordered by start and then kind."""
    found = []
    low = text.lower()
    if any(k in low for k in ("passw", "secret", "token", "api")):
        found += [("assign", m.start(), m.end(), m[2]) for m in ASSIGN.finditer(text) if len(m[2]) >= 6]
    if "AKIA" in text:
        found += [("access", m.start(), m.end(), m[0]) for m in ACCESS.finditer(text) if len(m[0]) >= 20]
    if long_hex_run(text):
        found += [("hex", m.start(), m.end(), m[0]) for m in HEX.finditer(text)]
    return sorted(found, key=lambda x: (x[1], KINDS.index(x[0])))


def further_spans(text: str) -> list[tuple[str, int, int, str]]:
    return [(k, m.start(), m.end(), m[0]) for k, (sign, p) in FURTHER.items() if sign in text for m in p.finditer(text)]


#: start and stop are the span's; the value, which is what is counted and masked, begins at `at` and ends with the span.
SPAN = "struct<kind:string,start:long,stop:long,at:long,hash:string>"
_SPAN_TYPE = pa.list_(pa.struct([("kind", pa.string()), ("start", pa.int64()), ("stop", pa.int64()), ("at", pa.int64()), ("hash", pa.string())]))
BASE = ("assign", "access", "hex")
#: A value's holders are joined with its counts in so many parts, so that no task gets all holders of a copied value.
SALTS = 8


def _digest(value: str) -> str:
    return hashlib.sha256(value.encode()).hexdigest()[:32]


def scan(docs: DataFrame) -> DataFrame:
    """docs with `found`, the candidate spans of the whole text, values only as hashes, and `own`, a digest of the text
    where it has candidates (else null). Other columns pass through; docs must not have columns of these two names."""
    from pyspark.sql.types import StructType

    schema = StructType([*docs.schema.fields, *StructType.fromDDL(f"found array<{SPAN}>, own string").fields])
    at = docs.columns.index("text")

    def fn(batch: pa.RecordBatch) -> pa.RecordBatch:
        found, own = [], []
        for t in (x or "" for x in batch.column(at).to_pylist()):
            spans = [*base_spans(t), *further_spans(t)]
            found.append([{"kind": k, "start": a, "stop": b, "at": b - len(v), "hash": _digest(v)} for k, a, b, v in spans])
            own.append(_digest(t) if spans else None)
        return pa.RecordBatch.from_arrays([*batch.columns, pa.array(found, _SPAN_TYPE), pa.array(own, pa.string())], [*batch.schema.names, "found", "own"])

    return map_texts(docs, fn, schema)


def ownership(found: DataFrame, repo: Column, owner: Column) -> DataFrame:
    """(hash, owners, repos, rows): distinct owners and repositories of every candidate over the whole corpus."""
    each = found.where(F.size("found") > 0).select(F.explode(F.array_distinct(F.transform("found", lambda x: x["hash"]))).alias("hash"), owner.alias("owner"), repo.alias("repo"))
    once = each.groupBy("hash", "owner", "repo").agg(F.count("*").alias("rows"))
    per_owner = once.groupBy("hash", "owner").agg(F.count("*").alias("repos"), F.sum("rows").alias("rows"))
    return per_owner.groupBy("hash").agg(F.count("*").alias("owners"), F.sum("repos").alias("repos"), F.sum("rows").alias("rows"))


def _joined(spans: Column) -> Column:
    return F.array_join(F.transform(spans, lambda x: F.concat_ws(":", x["kind"], x["start"].cast("string"), x["stop"].cast("string"))), ",")


def _order(kind: Column) -> Column:
    return F.array_position(F.array(*map(F.lit, KINDS)), kind).cast("int")


def verdicts(found: DataFrame, repo: Column, owner: Column, copied_owners: int, copied_repos: int) -> DataFrame:
    """(own, live array, shared array, most_owners, most_repos): the candidates of each distinct text.

    A value is shared, hence an example, if copied_owners or more owners have it, or copied_repos or more repositories
    however few their owners. What a text's spans are and whose values they hold follows from the text alone, so equal
    texts are judged once and no row needs an id.
    """
    stats = materialize(ownership(found, repo, owner), "secret-owners")
    each = found.where(F.size("found") > 0).select("own", "found").dropDuplicates(["own"]).select("own", F.explode("found").alias("s"))
    each = each.withColumn("hash", F.col("s.hash")).withColumn("salt", F.pmod(F.xxhash64("own"), F.lit(SALTS)).cast("int"))
    spread = stats.select("hash", "owners", "repos", F.explode(F.sequence(F.lit(0), F.lit(SALTS - 1))).alias("salt"))
    live = (F.col("owners") < copied_owners) & (F.col("repos") < copied_repos)
    return each.join(spread, ["hash", "salt"]).groupBy("own").agg(
        F.collect_list(F.when(live, F.col("s"))).alias("live"), F.collect_list(F.when(~live, F.col("s"))).alias("shared"),
        F.max("owners").alias("most_owners"), F.max("repos").alias("most_repos"),
    )


def _owner_and_repo() -> tuple[Column, Column]:
    """An owner is a `source`, a repository an owner's collection in one language; null counts as one of each."""
    owner = F.coalesce("source", F.lit(""))
    return owner, F.concat_ws("/", owner, F.coalesce("lang", F.lit("")))


def report(docs: DataFrame, copied_owners: int = 3, copied_repos: int = 20) -> DataFrame:
    """doc_id, n_assign, n_access, n_hex, base_sha256, spans, n_live, n_shared, most_owners, most_repos of every row.

    Null and empty texts have no spans; repeated rows, rows without a doc_id and rows that share one each get their own
    text's spans, and count once per owner. Empty tables give empty results, extra columns are ignored.
    """
    slim = docs.select("doc_id", "text", "source", "lang")
    found = materialize(scan(slim).drop("text"), "secret-found")
    owner, repo = _owner_and_repo()
    judged = materialize(verdicts(found, repo, owner, copied_owners, copied_repos), "secret-verdicts")
    base = F.filter("found", lambda s: s["kind"].isin(*BASE))
    added = F.filter(F.coalesce("live", F.array().cast(f"array<{SPAN}>")), lambda s: ~s["kind"].isin(*BASE))
    both = F.array_sort(
        F.transform(F.concat(base, added), lambda s: F.struct(s["start"].alias("start"), _order(s["kind"]).alias("o"), s["stop"].alias("stop"), s["kind"].alias("kind")))
    )
    count = lambda k: F.size(F.filter("found", lambda s: s["kind"] == k)).cast("long")
    some = held(found, judged).unionByName(found.where(F.size("found") == 0), allowMissingColumns=True)
    return some.select(
        "doc_id", *[count(k).alias(f"n_{k}") for k in BASE],
        F.sha2(_joined(base).cast("binary"), 256).alias("base_sha256"), _joined(both).alias("spans"),
        F.greatest(F.size("live"), F.lit(0)).cast("long").alias("n_live"), F.greatest(F.size("shared"), F.lit(0)).cast("long").alias("n_shared"),
        F.coalesce("most_owners", F.lit(0)).alias("most_owners"), F.coalesce("most_repos", F.lit(0)).alias("most_repos"),
    )


def held(found: DataFrame, judged: DataFrame, how: str = "inner") -> DataFrame:
    """Rows with candidates, joined with the verdicts on their text; copies of one text are dealt out by their other columns."""
    others = [c for c in found.columns if c not in ("text", "found", "own")]
    rows = found.where(F.size("found") > 0).withColumn("salt", F.pmod(F.xxhash64(*others), F.lit(SALTS)).cast("int"))
    spread = judged.withColumn("salt", F.explode(F.sequence(F.lit(0), F.lit(SALTS - 1))))
    return rows.join(spread, ["own", "salt"], how).drop("salt")


def masked_ranges(spans: list[dict]) -> list[tuple[int, int]]:
    """Where the values of some spans lie, overlapping and touching ones united, ascending."""
    out: list[tuple[int, int]] = []
    for a, b in sorted((s["at"], s["stop"]) for s in spans):
        if out and a <= out[-1][1]:
            out[-1] = (out[-1][0], max(b, out[-1][1]))
        else:
            out.append((a, b))
    return out


def redact(docs: DataFrame, copied_owners: int = 3, copied_repos: int = 20, mark: str = "<secret>") -> DataFrame:
    """docs with every owner-specific credential's value replaced by mark; copied examples and clean texts stay as they are.

    Values that overlap are masked as one. Only documents that hold a candidate are shuffled; the others pass straight
    through. doc_id plays no part: each row is judged by its own text. Null texts stay null; columns of docs may have
    any names.
    """
    names = docs.columns
    plain = docs.select(*[F.col(f"`{c}`").alias("text" if c == "text" else f"c{i}") for i, c in enumerate(names)])
    at, own_lang, own_source = names.index("text"), *(f"c{names.index(c)}" for c in ("lang", "source"))
    found = scan(plain)
    slim = materialize(found.where(F.size("found") > 0).select(F.col(own_source).alias("source"), F.col(own_lang).alias("lang"), "found", "own"), "secret-found")
    owner, repo = _owner_and_repo()
    judged = materialize(verdicts(slim, repo, owner, copied_owners, copied_repos).where(F.size("live") > 0).select("own", "live"), "secret-live")

    def fn(batch: pa.RecordBatch) -> pa.RecordBatch:
        out = []
        for text, live in zip(batch.column("text").to_pylist(), batch.column("live").to_pylist(), strict=True):
            for a, b in reversed(masked_ranges(live or [])):
                text = text[:a] + mark + text[b:]
            out.append(text)
        cols = batch.columns[: len(names)]
        cols[at] = pa.array(out, batch.column("text").type)
        return pa.RecordBatch.from_arrays(cols, names)

    dirty = held(found, judged, "left").select(*plain.columns, "live")
    return found.where(F.size("found") == 0).select(*plain.columns).toDF(*names).unionByName(map_texts(dirty, fn, docs.schema))


def op5_secret_scan(spark: SparkSession, sf_dir: str) -> DataFrame:
    return report(table(spark, sf_dir, "documents"))
