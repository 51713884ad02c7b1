"""Secret scans with multipart credential linking, in DataFrame functions only.

Base kinds (assign, access, hex) are reported wherever they occur.  Weak parts, that is identifiers, secret-looking
values and endpoints that would be noise alone, are reported only where complementary parts lie within ``scope``
code points: a weak identifier near any secret, a weak secret near any identifier, an endpoint near both.  Parts
meet in interval joins: equal document and cell of ``scope`` code points, starts at most ``scope`` apart; semi joins,
so no pairs are made.  Only documents with weak parts take part; all others pass straight through.

Positions are code points.  ``split`` and ``regexp_extract_all`` walk the same matches, so the lengths of the pieces
between and of the matches add up to the positions.

Defined cases: a null or empty text has no span and the digest of the empty string; repeated rows are scanned row by
row; weak parts that overlap a base span are not repeated; an empty table gives an empty result; other columns
are ignored.
"""

from __future__ import annotations

from functools import reduce

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from sharebatch.llm.common import documents, materialise

SCOPE = 240
#: The patterns of the base kinds.  A run shorter than the least length can hold no longer one.
ASSIGN = r"""((?i:password|passwd|secret|token|api_?key))["']?\x20*[:=]\x20*["']?([A-Za-z0-9+/_.=-]+)"""
ACCESS = r"AKIA[A-Z0-9]{14,}"
HEX = r"[0-9a-f]{16,}"
ASSIGN_VALUE = 12
#: Weak parts.  A name may stand behind a prefix, as in AWS_ACCESS_KEY_ID or awsAccessKeyId.
_NAME = r"(?:(?<![A-Za-z0-9])|(?<=[a-z0-9])(?=[A-Z]))"
IDENTIFIER = (
    r"(?<![A-Za-z0-9])(?:AKIA[A-Z0-9]{8,13}|ASIA[A-Z0-9]{8,})(?![A-Z0-9])"
    rf"""|{_NAME}(?i:access_?key_?id|client_?id|account_?id|user_?name|login)["']?\x20*[:=]\x20*["']?[A-Za-z0-9_.@-]{{4,}}"""
)
SECRET = (
    r"(?<![A-Za-z0-9+/_.-])(?=[A-Za-z+/]*[0-9])(?=[a-z0-9+/]*[A-Z])(?=[A-Z0-9+/]*[a-z])[A-Za-z0-9+/]{20,}(?![A-Za-z0-9+/])"
    rf"""|{_NAME}(?i:pwd|passphrase|credential|private_?key)["']?\x20*[:=]\x20*["']?[^\x20\x09-\x0D"']{{6,}}"""
)
ENDPOINT = r"(?<![A-Za-z0-9])[a-z][a-z0-9+.-]{1,15}://[A-Za-z0-9_.:@/?&=%~#+-]{4,}"
KINDS = ("assign", "access", "hex", "weak_identifier", "weak_secret", "endpoint")
_SPAN = "array<struct<s:int,e:int>>"


def find(text: Column, pattern: str, value_group: int = 0, least: int = 0) -> Column:
    """Spans of all matches; with ``value_group``, only of those whose group has ``least`` characters."""
    matches = F.regexp_extract_all(text, F.lit(pattern), F.lit(0))
    gaps = F.split(text, pattern, -1)
    lengths = F.zip_with(gaps, matches, lambda g, m: F.struct(F.length(g).alias("g"), F.length(m).alias("m")))
    values = F.regexp_extract_all(text, F.lit(pattern), F.lit(value_group))
    both = F.zip_with(lengths, values, lambda x, v: F.struct(x["g"].alias("g"), x["m"].alias("m"), F.length(v).alias("v")))
    zero = F.struct(F.lit(0).alias("at"), F.array().cast(_SPAN).alias("found"))

    def add(acc: Column, x: Column) -> Column:
        start = acc["at"] + x["g"]
        end = start + x["m"]
        span = F.array(F.struct(start.alias("s"), end.alias("e")))
        grown = F.when(x["v"] >= least, F.concat(acc["found"], span)).otherwise(acc["found"])
        return F.struct(F.coalesce(end, start).alias("at"), grown.alias("found"))

    spans = F.aggregate(both, zero, add, lambda acc: acc["found"])
    return F.when(text.rlike(pattern), spans).otherwise(F.array().cast(_SPAN))


def _scan(docs: DataFrame, id_col: str, text_col: str) -> DataFrame:
    rows = docs.select(F.monotonically_increasing_id().alias("row"), F.col(id_col).alias("doc_id"), F.coalesce(F.col(text_col), F.lit("")).alias("text"))
    text = F.col("text")
    none = F.array().cast(_SPAN)
    # without any identifier no weak part can be reported
    linked = text.rlike(f"{ACCESS}|{IDENTIFIER}")
    found = rows.select(
        "row",
        "doc_id",
        find(text, ASSIGN, 2, ASSIGN_VALUE).alias("assign"),
        find(text, ACCESS).alias("access"),
        find(text, HEX).alias("hex"),
        F.when(linked, find(text, IDENTIFIER)).otherwise(none).alias("weak_identifier"),
        F.when(linked, find(text, SECRET)).otherwise(none).alias("weak_secret"),
        F.when(linked, find(text, ENDPOINT)).otherwise(none).alias("endpoint"),
    )
    return materialise(found, "secret-parts")


def _tagged(kind: str) -> Column:
    return F.transform(kind, lambda x: F.struct(x["s"].alias("s"), x["e"].alias("e"), F.lit(kind).alias("kind")))


def _parts(scanned: DataFrame, kinds: tuple[str, ...]) -> DataFrame:
    tagged = [_tagged(kind) for kind in kinds]
    return scanned.select("row", F.explode(F.concat(*tagged)).alias("p")).select("row", "p.s", "p.e", "p.kind")


def near(left: DataFrame, right: DataFrame, scope: int) -> DataFrame:
    """Rows of ``left`` that have a part of ``right`` in the same document at most ``scope`` away."""
    cells = F.floor(F.col("s") / scope)
    reach = right.select(
        F.col("row").alias("_row"), F.col("s").alias("_s"), F.explode(F.array(cells - 1, cells, cells + 1)).alias("_cell")
    )
    meets = (F.col("row") == F.col("_row")) & (cells == F.col("_cell")) & (F.abs(F.col("s") - F.col("_s")) <= scope)
    return left.join(reach, meets, "left_semi")


def link_parts(scanned: DataFrame, scope: int) -> DataFrame:
    """(row, weak): the weak spans of a document that complementary parts confirm."""
    identifiers = _parts(scanned, ("access", "weak_identifier"))
    secrets = _parts(scanned, ("assign", "hex", "weak_secret"))
    confirmed = [
        near(_parts(scanned, ("weak_identifier",)), secrets, scope),
        near(_parts(scanned, ("weak_secret",)), identifiers, scope),
        near(near(_parts(scanned, ("endpoint",)), identifiers, scope), secrets, scope),
    ]
    hits = reduce(DataFrame.unionByName, confirmed)
    return hits.groupBy("row").agg(F.collect_list(F.struct("s", "e", "kind")).alias("weak"))


def _order(kind: Column) -> Column:
    return F.array_position(F.array(*[F.lit(k) for k in KINDS]), kind).cast("int")


def _written(spans: Column) -> Column:
    """kind:start:end by start, then kind, comma-joined."""
    keyed = F.transform(spans, lambda x: F.struct(x["s"].alias("s"), _order(x["kind"]).alias("o"), x["e"].alias("e"), x["kind"].alias("kind")))
    return F.array_join(F.transform(F.array_sort(keyed), lambda x: F.concat_ws(":", x["kind"], x["s"], x["e"])), ",")


def scan_secrets(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", scope: int = SCOPE) -> DataFrame:
    """(doc_id, n_assign, n_access, n_hex, base, found) with arrays of (s, e, kind) for every row."""
    scanned = _scan(docs, id_col, text_col)
    has_weak = F.size("weak_identifier") + F.size("weak_secret") + F.size("endpoint") > 0
    # only these are joined
    linked = scanned.where(has_weak)
    plain = scanned.where(~has_weak).withColumn("weak", F.lit(None).cast("array<struct<s:int,e:int,kind:string>>"))
    both = plain.unionByName(linked.join(link_parts(linked, scope), "row", "left"))
    kinds = [_tagged(k) for k in KINDS[:3]]
    rows = both.withColumn("base", F.concat(*kinds))
    fresh = F.filter(
        F.coalesce("weak", F.array().cast("array<struct<s:int,e:int,kind:string>>")),
        lambda w: ~F.exists("base", lambda b: (b["s"] < w["e"]) & (w["s"] < b["e"])),
    )
    return rows.select(
        "doc_id",
        *[F.size(k).cast("long").alias(f"n_{k}") for k in KINDS[:3]],
        "base",
        F.concat("base", fresh).alias("found"),
    )


def op3_secret_scans(spark: SparkSession, sf_dir: str) -> DataFrame:
    found = scan_secrets(documents(spark, sf_dir))
    return found.select(
        "doc_id", "n_assign", "n_access", "n_hex", F.sha2(_written(F.col("base")).cast("binary"), 256).alias("base_sha256"), _written(F.col("found")).alias("spans")
    )
