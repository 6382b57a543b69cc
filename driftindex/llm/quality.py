"""Host-level quality rules (operator 5), in DataFrame functions only.

Each document gets five rule verdicts. Failures are summed by host (here: ``source``); a host's rate of
each rule is shrunk towards the rate of all hosts by a beta prior whose strength is fitted to the spread
of the host rates (method of moments). A host with a shrunk rate above ``host_limit`` in any rule is
rejected, and its verdict is joined back: its documents go. All others are kept unless they fail a base rule.

Defined cases. Null text: no words, so the document fails the base rule. Null host: a host of its own.
Empty table: empty result. Repeated rows are counted and returned each. Extra columns are carried along by
``judge`` and never read; where one has the name of a result (upper or lower case), the result takes its place.
``keep_good`` returns all columns of the input as they are.

The host of a document is the column ``host``, ``source`` unless another is named: the given table has no URL.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, functions as F

from .common import WORD, free_name, materialize

#: Low 22 bits of a sort key hold the position of a window; longer documents take the exact long path.
_POSITION_BITS = 22
MIN_WORDS = 50
REPEAT_PERCENT = 50
#: Soft rules: symbols per 100 words, repeated lines per 100 lines, mean word length.
SYMBOL_PERCENT = 100
LINE_PERCENT = 50
WORD_LENGTHS = (2, 20)
#: A host is rejected when the shrunk rate of one rule is above this.
HOST_LIMIT = 0.75
#: Bounds of the prior's strength, in documents.
STRENGTH = (2.0, 10_000.0)
#: Host tables up to so many rows are broadcast; larger ones are joined by shuffle (AQE splits hot hosts).
BROADCAST_HOSTS = 100_000
RULES = ("few_words", "repeats", "symbols", "lines", "word_length")


def _covered(starts: Column) -> Column:
    """Words covered by 3-word windows that start at the given ascending positions."""
    nexts = F.slice(starts, 2, F.size(starts))
    return F.when(F.size(starts) == 0, F.lit(0).cast("long")).otherwise(
        F.lit(3).cast("long")
        + F.aggregate(F.zip_with(F.slice(starts, 1, F.greatest(F.size(starts) - 1, F.lit(0))), nexts, lambda a, b: F.least(b - a, F.lit(3).cast("long"))), F.lit(0).cast("long"), lambda s, x: s + x)
    )


def with_features(docs: DataFrame, text: str = "text") -> DataFrame:
    """Adds n_words, word_chars, n_symbols, n_dup_lines, n_repeat_words and n_lines (all long).

    Repeated windows are found within the row: 64-bit window hashes are sorted as packed primitives (hash
    bits above, position below), equal neighbours are the repeats, and rows whose packed bits agree while
    the full hashes do not (or with too many words to pack) take an exact sort of (hash, position) pairs.
    """
    body = F.coalesce(F.col(text), F.lit(""))
    names = {n: free_name(docs, f"q_{n}") for n in ("words", "lines", "hashes", "packed", "starts")}
    words, lines, hashes, packed, starts = (F.col(f"`{n}`") for n in names.values())
    mask = (1 << _POSITION_BITS) - 1
    n = F.size(words)
    df = docs.withColumns({names["words"]: F.regexp_extract_all(body, F.lit(WORD), F.lit(0)), names["lines"]: F.filter(F.split(body, "\n"), lambda x: F.length(F.translate(x, " \t\n\x0b\f\r", "")) > 0)})
    df = df.withColumn(names["hashes"], F.when(n >= 3, F.transform(F.slice(words, 1, n - 2), lambda w, i: F.xxhash64(w, F.get(words, i + 1), F.get(words, i + 2)))).otherwise(F.array().cast("array<bigint>")))
    df = df.withColumn(names["packed"], F.sort_array(F.transform(hashes, lambda h, i: h.bitwiseAND(F.lit(~mask)).bitwiseOR(i.cast("long")))))

    top = lambda x: F.shiftright(x, _POSITION_BITS)
    at = lambda x: F.get(hashes, x.bitwiseAND(F.lit(mask)).cast("int"))
    near = F.filter(packed, lambda x, k: (top(F.coalesce(F.get(packed, k + 1), F.bitwise_not(x))) == top(x)) | (top(F.coalesce(F.get(packed, k - 1), F.bitwise_not(x))) == top(x)))
    pairs = F.sort_array(F.transform(hashes, lambda h, i: F.struct(h.alias("h"), i.cast("long").alias("i"))))
    slow = F.sort_array(F.transform(F.filter(pairs, lambda x, k: F.coalesce(F.get(pairs, k + 1)["h"] == x["h"], F.lit(False)) | F.coalesce(F.get(pairs, k - 1)["h"] == x["h"], F.lit(False))), lambda x: x["i"]))
    near_name = free_name(df, "q_near")
    df = df.withColumn(near_name, near)
    close = F.col(f"`{near_name}`")
    unlike = F.exists(F.zip_with(close, F.slice(close, 2, F.greatest(F.size(close), F.lit(1))), lambda a, b: (top(a) == top(b)) & (at(a) != at(b))), lambda x: F.coalesce(x, F.lit(False)))
    df = df.withColumn(names["starts"], F.when((n > mask) | unlike, slow).otherwise(F.sort_array(F.transform(close, lambda x: x.bitwiseAND(F.lit(mask))))))
    df = df.withColumns(
        {
            "n_words": n.cast("long"),
            "word_chars": F.length(F.array_join(words, "")).cast("long"),
            "n_symbols": F.regexp_count(body, F.lit(r"[#*$%&|<>]")).cast("long"),
            "n_dup_lines": (F.size(lines) - F.size(F.array_distinct(lines))).cast("long"),
            "n_repeat_words": _covered(starts),
            "n_lines": F.size(lines).cast("long"),
        }
    )
    return df.drop(*names.values(), near_name)


def rule_columns() -> dict[str, Column]:
    """Each rule's failure, in whole numbers so that every engine agrees."""
    words = F.col("n_words")
    return {
        "few_words": words < MIN_WORDS,
        "repeats": 100 * F.col("n_repeat_words") > REPEAT_PERCENT * words,
        "symbols": 100 * F.col("n_symbols") > SYMBOL_PERCENT * words,
        "lines": 100 * F.col("n_dup_lines") > LINE_PERCENT * F.col("n_lines"),
        "word_length": (words > 0) & ((F.col("word_chars") < WORD_LENGTHS[0] * words) | (F.col("word_chars") > WORD_LENGTHS[1] * words)),
    }


def host_verdicts(scored: DataFrame, host: str) -> DataFrame:
    """Per host: n_docs, fails_<rule>, rate_<rule> (shrunk) and host_rejected. One partial aggregate and shuffle."""
    hosts = scored.groupBy(F.col(f"`{host}`").alias("host")).agg(F.count(F.lit(1)).alias("n_docs"), *(F.sum(F.col(f"fails_{r}").cast("long")).alias(f"fails_{r}") for r in RULES))
    overall = hosts.agg(F.sum("n_docs").alias("a_docs"), F.count(F.lit(1)).alias("a_hosts"), *(F.sum(f"fails_{r}").alias(f"a_{r}") for r in RULES))
    hosts = hosts.crossJoin(F.broadcast(overall))  # one row
    mean = {r: F.col(f"a_{r}") / F.col("a_docs") for r in RULES}
    spread = hosts.agg(*(F.sum(F.col("n_docs") * F.pow(F.col(f"fails_{r}") / F.col("n_docs") - mean[r], 2)).alias(f"s_{r}") for r in RULES))
    hosts = hosts.crossJoin(F.broadcast(spread))
    rates = {}
    for r in RULES:
        binomial = mean[r] * (1 - mean[r])
        between = F.col(f"s_{r}") / F.col("a_docs") - binomial * F.col("a_hosts") / F.col("a_docs")
        strength = F.when(between > 0, F.greatest(F.lit(STRENGTH[0]), F.least(F.lit(STRENGTH[1]), binomial / F.nullif(F.greatest(between, F.lit(0.0)), F.lit(0.0)) - 1))).otherwise(F.lit(STRENGTH[1]))
        rates[f"rate_{r}"] = (F.col(f"fails_{r}") + strength * mean[r]) / (F.col("n_docs") + strength)
    hosts = hosts.withColumns(rates)
    bad = F.lit(False)
    for r in RULES:
        bad = bad | (F.col(f"rate_{r}") > HOST_LIMIT)
    return hosts.select("host", "n_docs", *(f"fails_{r}" for r in RULES), *rates, bad.alias("host_rejected"))


RESULTS = ("n_words", "word_chars", "n_symbols", "n_dup_lines", "n_repeat_words", "n_lines", *(f"fails_{r}" for r in RULES), "host_rejected", "base_failed", "kept")


def judge(docs: DataFrame, *, text: str = "text", host: str = "source", keep_text: bool = True) -> DataFrame:
    """``docs`` with the features, base_failed, host_rejected and kept.

    The scored rows are written once (without the text unless ``keep_text``), since the host table and the
    join back both read them.
    """
    body, place = free_name(docs, "q_body"), free_name(docs, "q_of_host")
    carried = [c for c in docs.columns if c.lower() not in RESULTS and (keep_text or c != text)]
    named = docs.select(*(F.col(f"`{c}`") for c in carried), F.col(f"`{text}`").alias(body), F.col(f"`{host}`").alias(place))
    scored = with_features(named, body).withColumns({f"fails_{r}": c for r, c in rule_columns().items()})
    scored = materialize(scored.drop(body), "quality")
    hosts = materialize(host_verdicts(scored, place).select("host", "host_rejected"), "hosts")
    key = free_name(scored, "q_host")
    hosts = hosts.withColumnRenamed("host", key)
    if hosts.count() <= BROADCAST_HOSTS:
        hosts = F.broadcast(hosts)
    joined = scored.join(hosts, scored[place].eqNullSafe(hosts[key]), "left").drop(key, place)
    return joined.withColumn("base_failed", F.col("fails_few_words") | F.col("fails_repeats")).withColumn("kept", ~F.col("base_failed") & ~F.col("host_rejected"))


def keep_good(docs: DataFrame, *, text: str = "text", host: str = "source") -> DataFrame:
    """The rows of ``docs`` that are kept, with the columns of ``docs`` (extra ones of any name included)."""
    inner = docs.select(F.col(text).alias("text"), F.col(host).alias("host"), F.struct(*(F.col(f"`{c}`") for c in docs.columns if c != text)).alias("row"))
    judged = judge(inner, text="text", host="host").where("kept")
    return judged.select(*(F.col("text").alias(c) if c == text else F.col("row")[c].alias(c) for c in docs.columns))


def op5_quality(spark, sf_dir: str) -> DataFrame:
    docs = spark.read.parquet(f"{sf_dir}/documents.parquet").select("doc_id", "text", "source")
    return judge(docs, keep_text=False).select("doc_id", "n_words", "word_chars", "n_symbols", "n_dup_lines", "n_repeat_words", "base_failed", "kept")


def _features_sql(documents: str) -> str:
    """DuckDB SQL of the features and rule failures of a relation (doc_id, text, source)."""
    return f"""
 q_rows AS (SELECT row_number() OVER () AS rid, doc_id, source, coalesce(text, '') AS body FROM {documents}),
 q_words AS (SELECT rid, regexp_extract_all(body, '[^\\x20\\x09-\\x0D]+') AS w FROM q_rows),
 q_windows AS (SELECT rid, unnest(range(1, len(w) - 1)) AS i, w FROM q_words WHERE len(w) >= 3),
 q_keys AS (SELECT rid, i, [w[i], w[i + 1], w[i + 2]] AS k FROM q_windows),
 q_dups AS (SELECT rid, i, count(*) OVER (PARTITION BY rid, k) AS c FROM q_keys),
 q_hits AS (SELECT rid, i, lead(i) OVER (PARTITION BY rid ORDER BY i) AS j FROM q_dups WHERE c > 1),
 q_repeats AS (SELECT rid, sum(least(coalesce(j - i, 3), 3))::BIGINT AS n FROM q_hits GROUP BY rid),
 q_lines AS (SELECT rid, count(*)::BIGINT AS n_lines, (count(*) - count(DISTINCT l))::BIGINT AS n_dup
   FROM (SELECT rid, unnest(string_split(body, chr(10))) AS l FROM q_rows) WHERE regexp_matches(l, '[^\\x20\\x09-\\x0D]') GROUP BY rid),
 q_feats AS (SELECT r.doc_id, r.source, len(w.w)::BIGINT AS n_words, length(array_to_string(w.w, ''))::BIGINT AS word_chars,
   len(regexp_extract_all(r.body, '[#*$%&|<>]'))::BIGINT AS n_symbols, coalesce(l.n_dup, 0)::BIGINT AS n_dup_lines,
   coalesce(p.n, 0)::BIGINT AS n_repeat_words, coalesce(l.n_lines, 0)::BIGINT AS n_lines
   FROM q_rows r JOIN q_words w USING (rid) LEFT JOIN q_lines l USING (rid) LEFT JOIN q_repeats p USING (rid)),
 q_rules AS (SELECT *, n_words < {MIN_WORDS} AS f0, 100 * n_repeat_words > {REPEAT_PERCENT} * n_words AS f1, 100 * n_symbols > {SYMBOL_PERCENT} * n_words AS f2,
   100 * n_dup_lines > {LINE_PERCENT} * n_lines AS f3, n_words > 0 AND (word_chars < {WORD_LENGTHS[0]} * n_words OR word_chars > {WORD_LENGTHS[1]} * n_words) AS f4 FROM q_feats)"""


def _hosts_sql() -> str:
    counts = ", ".join(f"sum(f{i}::INT)::DOUBLE AS c{i}" for i in range(5))
    spread = ", ".join(f"sum(n * pow(c{i} / n - a{i}, 2)) / any_value(docs) - any_value(a{i} * (1 - a{i}) * hosts / docs) AS b{i}" for i in range(5))
    low, high = STRENGTH
    strength = ", ".join(f"CASE WHEN b{i} > 0 THEN greatest({low}, least({high}, a{i} * (1 - a{i}) / b{i} - 1)) ELSE {high} END AS s{i}" for i in range(5))
    bad = " OR ".join(f"(c{i} + s{i} * a{i}) / (n + s{i}) > {HOST_LIMIT}" for i in range(5))
    return f"""
 q_hosts AS (SELECT source AS host, count(*)::DOUBLE AS n, {counts} FROM q_rules GROUP BY source),
 q_all AS (SELECT sum(n) AS docs, count(*)::DOUBLE AS hosts, {", ".join(f"sum(c{i}) / sum(n) AS a{i}" for i in range(5))} FROM q_hosts),
 q_spread AS (SELECT {spread} FROM q_hosts, q_all),
 q_strength AS (SELECT {strength} FROM q_spread, q_all),
 q_verdicts AS (SELECT host, {bad} AS rejected FROM q_hosts, q_all, q_strength)"""


ORACLE_SQL = f"""WITH {_features_sql("documents")}, {_hosts_sql()}
SELECT r.doc_id, n_words, word_chars, n_symbols, n_dup_lines, n_repeat_words, (f0 OR f1) AS base_failed, NOT (f0 OR f1) AND NOT v.rejected AS kept
FROM q_rules r JOIN q_verdicts v ON r.source IS NOT DISTINCT FROM v.host"""
