"""URL filters: host and path rules, then word segmentation and naive Bayes.

Host and path come from string functions. Of the rules whose host equals the url's host
or a parent domain of it, and whose path begins the url's path, the longest decides.
The other urls are judged by the method: a unigram Viterbi search splits each run of
letters in host and path into words, and a multinomial naive Bayes model over these words
gives the odds of ``block``.

The unigram model's words and counts are those of a corpus: the text of all pages, what
stands alone in all urls, and the examples' words. Its vocabulary is the VOCABULARY
commonest of them, so what is sent to the workers never grows with the data.

Naive Bayes starts from a few names of either kind (EXAMPLES, a parameter): public
categories of unwanted sites and of ordinary ones. That first model, without the words
that very many urls have, labels all urls of the table, and the model that judges is fitted on all of them and the examples, once more:
so it knows the words that stand beside the examples' words and what is common to all
urls. Words of the rules are left out, as the rules speak for them.

Results: host and path are empty where the url is null or has no ``://``; such urls match
no rule. Urls without a known word have odds 0 and are allowed, as are ties. Rows keep
their number; equal urls get equal verdicts. An empty table gives an empty result.
"""

from __future__ import annotations

import math
import re
from collections import Counter
from dataclasses import dataclass

import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from .common import drop_staged, stage

UPPER, LOWER = "ABCDEFGHIJKLMNOPQRSTUVWXYZ", "abcdefghijklmnopqrstuvwxyz"

#: Share of all urls from which on a word is furniture (blog, html), which the first model leaves out.
FURNITURE = 0.05
#: What naive Bayes adds to every count, for the examples and for all urls.
ADDED, ADDED_ALL = 1.0, 0.01
#: Words of the unigram model, and letters of the longest of them.
VOCABULARY = 20_000
LONGEST = 24
# Examples of either kind. A name is a few words.
BLOCK_NAMES = """
casino win, free casino, online casino bonus, poker room, free bets, sports betting, bet now, lucky slots, jackpot slots,
lottery winner, win prize, cheap pills, pills online, cheap pharmacy, viagra pills, diet pills, payday loan, cheap loans,
fast cash, free cash, easy money, replica watches, cheap replica, xxx video, porn tube, free porn, adult cams, sex chat,
escort girls, nude cams, ads track, ad server, ads banner, click track, track click, popup ads, tracking pixel, spam offer,
free offer, cheap deals, warez crack, keygen crack, torrent warez, hot singles
"""
ALLOW_NAMES = """
news daily, world news, local news, blog, my blog, tech blog, travel blog, wiki, open wiki, docs, developer docs, library,
public library, school, university research, science journal, history museum, health care, city government, music review,
art gallery, book review, food recipes, weather report, forum, user forum, support help, about us, contact, article archive,
learn code, online course, open data, data center, home page, mobile site, photo album, video lessons, garden club,
sports club, free software, film review, family history, job search, shop, street map
"""
EXAMPLES = (BLOCK_NAMES, ALLOW_NAMES)
RULES = (("allow", "com", "/"), ("block", "example.com", "/en/"), ("allow", "www.example.com", "/en/"), ("block", "net", "/es/"), ("block", "net", "/fr/"))


def split_url(url: Column) -> tuple[Column, Column]:
    """Host (A-Z lowered) and path columns."""
    url = F.coalesce(url, F.lit(""))
    at = F.instr(url, "://")
    rest = F.when(at > 0, F.substring(url, at + 3, F.length(url))).otherwise("")
    host = F.regexp_extract(rest, r"^[^/?#]*", 0)
    path = F.regexp_extract(F.substring(rest, F.length(host) + 1, F.length(rest)), r"^[^?#]*", 0)
    return F.translate(host, UPPER, LOWER), path


def match_rule(host: Column, path: Column, rules=RULES) -> tuple[Column, Column]:
    """The longest rule that fits, as text, and its verdict; null where none fits. Ties go to the longer host."""
    rule = verdict = None
    for kind, h, p in sorted(rules, key=lambda r: (-len(r[1] + r[2]), -len(r[1]))):
        fits = ((host == h) | host.endswith("." + h)) & path.startswith(p)
        rule = F.when(fits, h + p) if rule is None else rule.when(fits, h + p)
        verdict = F.when(fits, kind) if verdict is None else verdict.when(fits, kind)
    none = F.lit(None).cast("string")
    return (none, none) if rule is None else (rule, verdict)


def rule_words(rules=RULES) -> set[str]:
    """Words that stand in the rules: they tell what a rule decides, nothing more."""
    return {w for _, h, p in rules for w in re.findall("[a-z]+", (h + p).lower())}


@dataclass
class Segmenter:
    """Unigram Viterbi segmentation of lower-case letter runs."""

    cost: dict[str, float]
    longest: int
    #: An unknown piece costs what a word counted once does, and more for each letter.
    piece: float
    letter: float

    @staticmethod
    def fit(counts: dict[str, int]) -> Segmenter:
        """Costs are negative log shares of all counts."""
        total = sum(counts.values()) + 1
        cost = {w: math.log(total / n) for w, n in counts.items() if w and n > 0}
        return Segmenter(cost, max(map(len, cost), default=0), math.log(total), math.log(10.0))

    def price(self, piece: str) -> float:
        return self.cost.get(piece, self.piece + self.letter * len(piece))

    def split(self, run: str) -> list[str]:
        """Pieces of the cheapest split: words, and unknown pieces between them; ties go to the longer last piece."""
        n = len(run)
        # by whether the split ends in an unknown piece: one that goes on costs its letters alone
        best, back = [[0.0, math.inf]], [[0, 0]]
        for j in range(1, n + 1):
            cheapest, at = math.inf, 0
            for k in range(max(0, j - self.longest), j):
                w = self.cost.get(run[k:j])
                if w is not None and min(best[k]) + w < cheapest:
                    cheapest, at = min(best[k]) + w, k
            begun, goes_on = best[j - 1][0] + self.piece + self.letter, best[j - 1][1] + self.letter
            best.append([cheapest, min(begun, goes_on)])
            back.append([at, j - 1 if begun < goes_on else back[j - 1][1]])
        out, j = [], n
        while j:
            unknown = best[j][1] < best[j][0]
            i = back[j][unknown]
            out.append(run[i:j])
            if unknown and i:  # what an unknown piece follows is a word
                j = i
                i = back[j][0]
                out.append(run[i:j])
            j = i
        return out[::-1]


@dataclass
class NaiveBayes:
    """Multinomial naive Bayes of block against allow; words it has not seen count for nothing."""

    prior: float
    weight: dict[str, float]

    @staticmethod
    def fit(block: dict[str, float], allow: dict[str, float], prior: float = 0.0, added: float = ADDED) -> NaiveBayes:
        """From the counts of words in either kind, each with something added."""
        words = set(block) | set(allow)
        nb, na = sum(block.values()) + added * len(words), sum(allow.values()) + added * len(words)
        weight = {w: math.log((block.get(w, 0) + added) / nb) - math.log((allow.get(w, 0) + added) / na) for w in words}
        return NaiveBayes(prior, weight)

    def odds(self, words: list[str]) -> float:
        """Log odds of block; 0 without a known word."""
        known = [self.weight[w] for w in words if w in self.weight]
        return self.prior + sum(known) if known else 0.0


def examples_of(text: str) -> list[list[str]]:
    return [name.split() for name in text.replace("\n", " ").split(",") if name.strip()]


def word_counts(urls: DataFrame, url: str = "url", text: str | None = None, vocabulary: int = VOCABULARY, examples: tuple[str, str] = EXAMPLES) -> dict[str, int]:
    """The commonest words of all texts (without markup) and of what stands alone in all urls, and the examples' words, with their counts.

    Words as common as one that does not fit the vocabulary are left out with it.
    """
    host, path = split_url(F.col(url))
    parts = [F.concat_ws("/", host, path)] + ([F.regexp_replace(F.col(text).cast("string"), "<[^>]*>", " ")] if text else [])
    words = urls.select(F.explode(F.regexp_extract_all(F.translate(F.concat_ws(" ", *parts), UPPER, LOWER), F.lit(rf"\b[a-z]{{1,{LONGEST}}}\b"), F.lit(0))).alias("word"))
    tally = stage(words.groupBy("word").count(), "url-words")
    # how many words have each count: a top-k of the words themselves would send one from every partition
    room, least = vocabulary, 1
    for r in tally.groupBy("count").agg(F.count("*").alias("words")).orderBy(F.desc("count")).toLocalIterator():
        if r["words"] > room:
            least = r["count"] + 1
            break
        room -= r["words"]
    counts = Counter({r["word"]: r["count"] for r in tally.where(F.col("count") >= least).collect()})
    drop_staged(tally)
    counts.update(w for text in examples for name in examples_of(text) for w in name)
    return dict(counts)


def with_words(parsed: DataFrame, segmenter: Segmenter, model: NaiveBayes | None = None) -> DataFrame:
    """parsed (host and path its last columns) with words (array) and, given a model, block_odds."""
    n = len(parsed.columns)

    def run(batches):
        runs = re.compile("[a-z]+")
        known: dict[str, list[str]] = {}
        for batch in batches:
            words = []
            for h, p in zip(batch.column(n - 2).to_pylist(), batch.column(n - 1).to_pylist(), strict=True):
                row = []
                for letters in runs.findall(f"{h}/{p}".lower()):
                    parts = known.get(letters)
                    if parts is None:
                        if len(known) > 100_000:
                            known.clear()
                        parts = known[letters] = segmenter.split(letters)
                    row += parts
                words.append(row)
            odds = [model.odds(row) if model else 0.0 for row in words]
            yield pa.RecordBatch.from_arrays([*batch.columns, pa.array(words, pa.list_(pa.string())), pa.array(odds, pa.float64())], names=[*batch.schema.names, "words", "block_odds"])

    schema = ", ".join([f"`{f.name}` {f.dataType.simpleString()}" for f in parsed.schema.fields] + ["words array<string>", "block_odds double"])
    return parsed.mapInArrow(run, schema)


def _parsed(urls: DataFrame, url: str) -> DataFrame:
    host, path = split_url(F.col(url))
    return urls.drop("host", "path", "rule", "verdict", "words", "block_odds").select("*", host.alias("host"), path.alias("path"))


def first_model(examples: tuple[str, str] = EXAMPLES, furniture: frozenset[str] = frozenset()) -> NaiveBayes:
    """The model of the examples alone, without words that most urls have."""
    return NaiveBayes.fit(*[Counter(w for name in examples_of(text) for w in name if w not in furniture) for text in examples])


def furniture_of(words: DataFrame, share: float = FURNITURE) -> frozenset[str]:
    """Words (array column words; n: how many urls) that more than a share of all urls have: 1 / share words a url at most."""
    total = words.agg(F.sum("n")).first()[0] or 0
    rows = words.select("n", F.explode(F.array_distinct("words")).alias("word")).groupBy("word").agg(F.sum("n").alias("n")).where(F.col("n") > share * total)
    return frozenset(r["word"] for r in rows.collect())


def fit(urls: DataFrame, segmenter: Segmenter, url: str = "url", rules=RULES, examples: tuple[str, str] = EXAMPLES, vocabulary: int = VOCABULARY) -> NaiveBayes:
    """Naive Bayes from all urls, labelled by the first model, and the examples; the vocabulary commonest known words count."""
    parsed = _parsed(urls.select(url), url).groupBy("host", "path").agg(F.count("*").alias("n")).select("n", "host", "path")
    furniture = furniture_of(with_words(parsed, segmenter).select("n", "words"))
    first = with_words(parsed, segmenter, first_model(examples, furniture)).withColumn("verdict", F.when(F.col("block_odds") > 0, "block").otherwise("allow"))
    # a null word stands for the url itself
    words = first.select("verdict", "n", F.explode(F.array_append("words", F.lit(None).cast("string"))).alias("word"))
    fit_word = F.col("word").isNull() | ~F.col("word").isin(sorted(rule_words(rules)))
    counts = words.where(fit_word).groupBy("word").pivot("verdict", ["block", "allow"]).agg(F.sum("n")).na.fill(0, ["block", "allow"])
    rows = counts.orderBy(F.col("word").isNotNull(), F.desc(F.col("block") + F.col("allow")), "word").limit(vocabulary + 1).collect()
    known = [r for r in rows if r["word"] in segmenter.cost]
    block, allow = [Counter({r["word"]: r[kind] for r in known if r[kind]}) + Counter(w for name in examples_of(text) for w in name) for kind, text in zip(("block", "allow"), examples, strict=True)]
    n = next(((r["block"], r["allow"]) for r in rows if r["word"] is None), (0, 0))
    named = [len(examples_of(text)) for text in examples]
    return NaiveBayes.fit(block, allow, math.log((n[0] + named[0] + 1) / (n[1] + named[1] + 1)), ADDED_ALL)


def judge(urls: DataFrame, url: str = "url", rules=RULES, text: str | None = None, examples: tuple[str, str] = EXAMPLES) -> DataFrame:
    """urls with host, path, rule, verdict, words (array) and block_odds (log odds of the method); columns of these names are replaced.

    text names a column whose words teach the segmentation; it does not come out.
    """
    segmenter = Segmenter.fit(word_counts(urls, url, text, examples=examples))
    model = fit(urls, segmenter, url, rules, examples)
    parsed = _parsed(urls.drop(text) if text else urls, url)
    rule, verdict = match_rule(F.col("host"), F.col("path"), rules)
    scored = with_words(parsed, segmenter, model)
    by_method = F.when(F.col("block_odds") > 0, "block").otherwise("allow")
    return scored.select(*parsed.columns, rule.alias("rule"), F.coalesce(verdict, by_method).alias("verdict"), "words", "block_odds")


def left_out(examples: tuple[str, str] = EXAMPLES) -> float:
    """Share of the examples that the first model labels rightly when it is fitted without them."""
    kinds = [examples_of(text) for text in examples]
    right = 0
    for k, names in enumerate(kinds):
        for i, name in enumerate(names):
            rest = [[x for j, x in enumerate(other) if other is not names or j != i] for other in kinds]
            odds = NaiveBayes.fit(*[Counter(w for x in side for w in x) for side in rest]).odds(name)
            right += odds > 0 if k == 0 else odds <= 0
    return right / max(1, sum(map(len, kinds)))
