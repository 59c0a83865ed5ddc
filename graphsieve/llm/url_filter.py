"""URL filter: path rules first, then a weighted vocabulary.

The vocabulary is a table of terms with weights. A term of at least `strict_weight` is strict, a lighter one soft. One Aho-Corasick
pass over the lower-cased url after its scheme finds all of them, query string and fragment included; a hit counts only
where no letter or digit stands directly before or after it. One strict hit blocks, and so do `soft_limit` distinct
soft ones. A rule that fits host and path overrides the vocabulary; the longest rule wins, and of equally long ones
the first.

The vocabulary is a parameter: a mapping, or what `read_vocabulary` collects from a table (term, weight) of at most
`most` rows, since it is sent to every task. The built-in one holds common English terms.

Edge cases. A null url, or one without `://`, has an empty host and an empty path and fits no rule; the vocabulary
sees a url without `://` whole. A null url is allowed.
Repeated rows give repeated results, a null id stays null, an empty table gives no rows, other columns are
ignored.
"""

from __future__ import annotations

from collections.abc import Iterator

import ahocorasick
import pandas as pd
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from .common import by_value

by_value(__name__)

# The rules (host, path, verdict) of the contract.
RULES = [
    ("org", "/", "allow"),
    ("example.org", "/es/", "block"),
    ("example.org", "/en/1", "block"),
    ("com", "/fr/", "allow"),
    ("com", "/de/", "block"),
]

# The built-in terms. One of these is enough,
STRICT = (
    "casino casinos gambling roulette blackjack jackpot sportsbook bookmaker porn porno pornography xxx hentai milf escort escorts camgirl camgirls "
    "nudes webcamsex sexcam viagra cialis levitra kamagra tramadol xanax oxycontin steroids phishing malware ransomware spyware keylogger botnet "
    "warez keygen crackz nulled cracked fakeid counterfeit ponzi pyramidscheme paydayloan paydayloans"
)
# of these two different ones.
SOFT = (
    "cheap cheapest pills pharmacy meds rx free freebie bet bets betting odds wager win winner winners prize lottery lotto bingo slot slots poker spam farm "
    "ads adserver popunder track tracker clickbait adult sexy sex nude naked hot dating singles hookup loan loans credit payday cash money bitcoin crypto forex "
    "invest rich replica replicas discount coupon coupons deal deals crack cracks serial torrent torrents magnet iptv proxy vpn hack hacks cheat cheats "
    "followers likes backlink backlinks seo essay essays diet weightloss slimming botox detox psychic horoscope download downloads apk mod"
)
VOCABULARY = dict.fromkeys(SOFT.split(), 0.5) | dict.fromkeys(STRICT.split(), 1.0)


def read_vocabulary(table: DataFrame, *, term: str = "term", weight: str = "weight", most: int = 1_000_000) -> dict[str, float]:
    """A vocabulary from a table; of a term's weights the largest counts. Null and empty terms are left out."""
    rows = table.select(F.lower(F.trim(F.col(term))).alias("term"), F.col(weight).cast("double").alias("weight")).where("term != '' AND weight IS NOT NULL")
    rows = rows.groupBy("term").agg(F.max("weight").alias("weight")).limit(most + 1).collect()
    if len(rows) > most:
        raise ValueError(f"the vocabulary has more than {most} terms")
    return {r.term: r.weight for r in rows}


def split_url(url: Column) -> tuple[Column, Column]:
    """Host, with A-Z lower-cased, and path of a url."""
    text = F.coalesce(url, F.lit(""))
    rest = F.regexp_extract(text, r"(?s)^.*?://(.*)$", 1)
    host = F.regexp_extract(rest, r"(?s)^([^/?#]*)", 1)
    path = F.regexp_extract(rest, r"(?s)^[^/?#]*([^?#]*)", 1)
    upper = "".join(map(chr, range(65, 91)))
    return F.translate(host, upper, upper.lower()), path


def rule_for(host: Column, path: Column, rules: list[tuple[str, str, str]]) -> Column:
    """A struct (rule, verdict) of the longest rule that fits, or null."""
    ordered = sorted(rules, key=lambda r: -len(r[0] + r[1]))
    out = F.lit(None).cast("struct<rule: string, verdict: string>")
    for at, start, verdict in reversed(ordered):
        fits = ((host == at) | host.endswith(f".{at}")) & path.startswith(start)
        out = F.when(fits, F.struct(F.lit(at + start).alias("rule"), F.lit(verdict).alias("verdict"))).otherwise(out)
    return out


def vocabulary_verdict(vocabulary: dict[str, float], strict_weight: float, soft_limit: int) -> object:
    """A pandas UDF: lower-cased text -> block or allow."""

    @F.pandas_udf("string")
    def verdict(texts: Iterator[pd.Series]) -> Iterator[pd.Series]:
        found = ahocorasick.Automaton()
        for term, weight in vocabulary.items():
            found.add_word(term, (term, weight >= strict_weight))
        found.make_automaton()

        def judge(text: str) -> str:
            hits = set()
            for end, (term, hard) in found.iter(text) if vocabulary else ():
                start = end - len(term) + 1
                if (start and text[start - 1].isalnum()) or text[end + 1 : end + 2].isalnum():
                    continue
                if hard:
                    return "block"
                hits.add(term)
            return "block" if len(hits) >= soft_limit else "allow"

        for batch in texts:
            yield batch.map(judge)

    return verdict


def judge_urls(
    pages: DataFrame,
    *,
    page_id: str = "page_id",
    url: str = "url",
    rules: list[tuple[str, str, str]] = RULES,
    vocabulary: dict[str, float] = VOCABULARY,
    strict_weight: float = 1.0,
    soft_limit: int = 2,
) -> DataFrame:
    """page_id, host, path, rule, verdict for every row of pages."""
    host, path = split_url(F.col(url))
    words = F.lower(F.regexp_replace(F.coalesce(F.col(url), F.lit("")), r"^[A-Za-z][A-Za-z0-9+.-]*://", ""))
    parts = pages.select(F.col(page_id).alias("page_id"), host.alias("host"), path.alias("path"), words.alias("words"))
    judged = parts.withColumn("by_rule", rule_for(F.col("host"), F.col("path"), rules))
    judge = vocabulary_verdict(vocabulary, strict_weight, soft_limit)
    by_terms = judge(F.col("words"))
    return judged.select("page_id", "host", "path", "by_rule.rule", F.coalesce("by_rule.verdict", by_terms).alias("verdict"))


def oracle(rules: list[tuple[str, str, str]] = RULES, vocabulary: dict[str, float] = VOCABULARY, strict_weight: float = 1.0, soft_limit: int = 2) -> str:
    """DuckDB SQL for judge_urls over `pages`: terms as regular expressions over the whole url after its scheme."""
    branches = lambda pick: " ".join(
        f"WHEN (host = '{h}' OR ends_with(host, '.{h}')) AND starts_with(path, '{p}') THEN '{pick((h, p, v))}'" for h, p, v in sorted(rules, key=lambda r: -len(r[0] + r[1]))
    )
    hit = lambda t: f"regexp_matches(words, '(^|[^\\pL\\pN]){t}($|[^\\pL\\pN])')"
    any_strict = " OR ".join(hit(t) for t, w in vocabulary.items() if w >= strict_weight) or "FALSE"
    softs = " + ".join(f"CAST({hit(t)} AS INTEGER)" for t, w in vocabulary.items() if w < strict_weight) or "0"
    return f"""
        WITH cut AS (SELECT page_id, lower(regexp_replace(COALESCE(url, ''), '^[A-Za-z][A-Za-z0-9+.-]*://', '')) AS words,
                            CASE WHEN instr(url, '://') > 0 THEN substr(url, instr(url, '://') + 3) ELSE '' END AS rest FROM pages),
        parts AS (SELECT page_id, words, translate(regexp_extract(rest, '^([^/?#]*)', 1), 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz') AS host,
                         regexp_extract(rest, '^[^/?#]*([^?#]*)', 1) AS path FROM cut)
        SELECT page_id, host, path,
               CASE {branches(lambda r: r[0] + r[1])} END AS rule,
               CASE {branches(lambda r: r[2])} WHEN {any_strict} THEN 'block' WHEN {softs} >= {soft_limit} THEN 'block' ELSE 'allow' END AS verdict
        FROM parts
    """
