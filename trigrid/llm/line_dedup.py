"""Line dedup with DataFrame functions only.

Lines are exploded and normalised to keys, each key is hashed to 128 bits, the distinct documents of a
hash are counted, and lines of keys over the threshold go everywhere except in the largest document id
that holds them. What stays is put together again by position.

Defined cases: a null or empty text is one empty line. A row with a null id identifies no document, so its
lines are neither counted nor dropped. Repeated rows of an id count as one document and lose the same lines.
An empty table gives an empty result. A document that loses all its lines keeps the empty text.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from .common import materialize, word_key

STRIPPED = " \t\n\x0b\x0c\r"
#: A line is hot if more than one document in HOT holds it: there are at most HOT times as many hot lines as a document has long lines on average.
HOT = 200


def _lines(text: Column) -> Column:
    return F.split(F.coalesce(text, F.lit("")), "\n", -1)


def _prefix(columns: list[str]) -> str:
    """What no column's name begins with."""
    prefix = "_"
    while any(c.lower().startswith(prefix) for c in columns):
        prefix += "_"
    return prefix


def line_dedup(
    docs: DataFrame, min_chars: int = 40, min_docs: int = 5, id_col: str = "doc_id", text_col: str = "text"
) -> DataFrame:
    """All columns of ``docs``, its text deduplicated, with ``n_lines`` (before) and ``n_dropped`` added.

    Columns of ``docs`` named like the added ones are replaced; inner columns have names that none of ``docs`` can have.
    """
    kept_columns = [c for c in docs.columns if c.lower() not in ("n_lines", "n_dropped")]
    x = _prefix(docs.columns)
    key, at, line, h, g, salt, keeper, n, gone = (x + c for c in ("id", "pos", "line", "h", "g", "salt", "keeper", "n", "gone"))
    base = docs.select(F.col(id_col).cast("long").alias(key), F.col(text_col).alias(line))
    exploded = base.where(F.col(key).isNotNull()).select(key, F.posexplode(_lines(F.col(line))).alias(at, line))
    trimmed = exploded.select(key, at, F.btrim(line, F.lit(STRIPPED)).alias(line))
    long_ones = trimmed.where(F.char_length(line) >= min_chars).select(key, at, word_key(F.col(line)).alias(line))
    hashed = long_ones.select(key, at, F.xxhash64(F.lit(17), line).alias(h), F.xxhash64(F.lit(91), line).alias(g))
    # Two steps: the first is keyed by document too, so that a line of every document is no hot key.
    counted = hashed.groupBy(h, g).agg(F.count_distinct(key).alias(n), F.max(key).alias(keeper)).where(F.col(n) >= min_docs)
    repeated = materialize(counted, "repeated-lines")  # written, as it is read for hot lines and for all
    # A hot line would be one large key here, so its documents are salted. Hot lines are few (see HOT) and broadcast; the salts grow with the documents.
    documents = docs.count()
    salts = min(4096, max(16, documents // 1_000_000))
    is_hot = F.col(n) > max(1, documents // HOT)
    hot = repeated.where(is_hot).select(F.col(h).alias(h + "0"), F.col(g).alias(g + "0"))
    marked = hashed.join(F.broadcast(hot), (F.col(h) == F.col(h + "0")) & (F.col(g) == F.col(g + "0")), "left")
    own_salt = F.when(F.col(h + "0").isNull(), F.lit(0)).otherwise(F.pmod(F.xxhash64(key), F.lit(salts)).cast("int"))
    salted = marked.select(key, at, h, g, own_salt.alias(salt))
    spread = F.when(is_hot, F.sequence(F.lit(0), F.lit(salts - 1))).otherwise(F.array(F.lit(0)))
    every = repeated.select(h, g, keeper, F.explode(spread).alias(salt))
    dropped = salted.join(every.hint("merge"), [h, g, salt]).where(F.col(key) < F.col(keeper)).groupBy(key).agg(F.collect_list(at).alias(gone))
    joined = docs.drop("n_lines", "n_dropped").join(dropped.hint("shuffle_hash"), docs[id_col].cast("long") == dropped[key], "left")
    lines = _lines(F.col(text_col))
    left = F.array_except(F.sequence(F.lit(0), F.size(lines) - 1), F.col(gone))
    kept = F.array_join(F.transform(left, lambda i: F.get(lines, i)), "\n")
    new_text = F.when(F.col(gone).isNull(), F.col(text_col)).otherwise(kept).alias(text_col)
    return joined.select(
        *(new_text if c == text_col else F.col(f"`{c}`") for c in kept_columns),
        F.size(lines).cast("long").alias("n_lines"), F.coalesce(F.size(gone), F.lit(0)).cast("long").alias("n_dropped"),
    )


def line_digest(docs: DataFrame, min_chars: int = 40, min_docs: int = 5) -> DataFrame:
    """doc_id, n_lines, n_dropped and the hash of the text that stays."""
    out = line_dedup(docs.select("doc_id", "text"), min_chars, min_docs)
    kept = F.sha2(F.coalesce("text", F.lit("")), 256).alias("kept_sha256")
    return out.select(F.col("doc_id").cast("long").alias("doc_id"), "n_lines", "n_dropped", kept)


ORACLE = r"""
WITH d AS (SELECT CAST(doc_id AS BIGINT) AS doc_id, string_split(coalesce(text, ''), chr(10)) AS ls FROM documents),
e AS (SELECT doc_id, unnest(ls) AS line, generate_subscripts(ls, 1) AS pos FROM d),
k AS (SELECT doc_id, pos, line, translate(trim(line, chr(32) || chr(9) || chr(10) || chr(11) || chr(12) || chr(13)),
        'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz') AS key FROM e),
r AS (SELECT key, max(doc_id) AS keeper FROM k WHERE length(key) >= 40 GROUP BY key HAVING count(DISTINCT doc_id) >= 5),
m AS (SELECT k.doc_id, k.pos, k.line, r.key IS NOT NULL AND k.doc_id < r.keeper AS gone FROM k LEFT JOIN r ON k.key = r.key)
SELECT doc_id, count(*)::BIGINT AS n_lines, count(*) FILTER (WHERE gone)::BIGINT AS n_dropped,
  sha256(coalesce(string_agg(line, chr(10) ORDER BY pos) FILTER (WHERE NOT gone), '')) AS kept_sha256
FROM m GROUP BY doc_id
"""
