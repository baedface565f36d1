"""Text front end and rule tagger (M01-M06), as window and array expressions without Python.

Classes of tokens: D determiner, P pronoun, R relative pronoun directly after a nominal, F function word or
sign, N the rest.  A chunk is a maximal run of N with the determiner before it; pronouns stand alone.
A mention's id is sent_id * BASE + the number of its head token, so system and key mentions meet on it.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from ..functions import lexicons as lex

#: Tokens of a sentence at most, in a mention's id.
BASE = 1_000_000
TOKEN = r"[\p{L}\p{N}#_]+|[^\s\p{L}\p{N}#_]"


def sentences(docs: DataFrame) -> DataFrame:
    """(doc_id, sent_id, text); a sentence ends after . ! ? or at a line's end."""
    cut = F.filter(F.transform(F.split("text", r"(?<=[.!?])\s+|\n+"), lambda s: F.trim(s)), lambda s: s != "")
    return docs.select("doc_id", F.posexplode(cut).alias("sent_id", "text")).withColumn("sent_id", F.col("sent_id").cast("bigint"))


def tokenize(sents: DataFrame) -> DataFrame:
    """(doc_id, sent_id, tok_id, form); tok_id counts from 1 in the sentence."""
    return sents.select("doc_id", "sent_id", F.posexplode(F.regexp_extract_all("text", F.lit(TOKEN), F.lit(0))).alias("tok_id", "form")).withColumn("tok_id", (F.col("tok_id") + 1).cast("bigint"))


def classify(form: Column) -> Column:
    """Class of a token by itself; a relative pronoun stands after a nominal only, which its neighbour tells."""
    low = F.lower(form)
    listed = low.isin(*lex.DETERMINERS, *lex.PRONOUNS, *lex.RELATIVES, *lex.FUNCTION_WORDS)
    # a sign is a token of one character, so longer ones need no look at what they begin with
    return (
        F.when(~listed & ((F.length(form) > 1) | form.rlike(r"^[\p{L}\p{N}#_]")), "N").when(low.isin(*lex.DETERMINERS), "D")
        .when(low.isin(*lex.PRONOUNS), "P").when(low.isin(*lex.RELATIVES), "R").otherwise("F")
    )


def chunk(tokens: DataFrame) -> DataFrame:
    """``chunk_sentences`` of sentences that are given as token rows."""
    words = F.array_sort(F.collect_list(F.struct("tok_id", "form")))
    return _chunked(tokens.groupBy("doc_id", "sent_id").agg(F.transform(words, lambda x: x["form"]).alias("w")))


def chunk_sentences(sents: DataFrame) -> DataFrame:
    """Mentions of (doc_id, sent_id, text): doc_id, mention_id, sent_id, start_tok, end_tok, text, norm_text, head, mods, m_type.

    A sentence is chunked inside its row, so nothing is shuffled and no token becomes a row.
    """
    return _chunked(sents.select("doc_id", "sent_id", F.regexp_extract_all("text", F.lit(TOKEN), F.lit(0)).alias("w")))


def _chunked(sents: DataFrame) -> DataFrame:
    """Chunks of (doc_id, sent_id, w), w the tokens in order: a chunk opens at each token that is no word after a word, and ends before the next that isn't."""
    one = lambda i: F.get("b", i)
    word = lambda i: one(i) == "N"
    before = lambda i: (i > 0) & word(i - 1)
    alone = lambda i: (one(i) == "P") | ((one(i) == "R") & before(i))
    marked = sents.where(F.size("w") > 0).withColumn("b", F.transform("w", classify)).withColumn("n", F.size("w"))
    at = F.sequence(F.lit(0), F.col("n") - 1)
    opens = F.filter(at, lambda i: alone(i) | (word(i) & ~before(i)))
    ends = F.filter(at, lambda i: alone(i) | (word(i) & ~F.coalesce(word(i + 1), F.lit(False))))
    found = marked.withColumns({"opens": opens, "ends": ends}).select("doc_id", "sent_id", "b", "w", F.explode(F.arrays_zip("opens", "ends")).alias("c"))
    first, last = F.col("c.opens"), F.col("c.ends")
    led = word(first) & (first > 0) & F.coalesce(one(first - 1) == "D", F.lit(False))
    runs = found.select("doc_id", "sent_id", one(first).alias("cls"), led.alias("led"), (first + 1).cast("bigint").alias("first_tok"), (last + 1).cast("bigint").alias("end_tok"), F.slice("w", first + 1, last - first + 1).alias("forms"))
    runs = runs.withColumn("text", F.array_join("forms", " "))
    m_type = F.when(F.col("cls") == "P", "pronoun").when(F.col("cls") == "R", "relative").when(~F.col("led") & F.regexp_like("text", F.lit("^[A-Z]")), "name").otherwise("nominal")
    return runs.select(
        "doc_id", (F.col("sent_id") * BASE + F.col("end_tok")).alias("mention_id"), "sent_id",
        (F.col("first_tok") - F.when(F.col("led"), 1).otherwise(0)).alias("start_tok"), "end_tok",
        "text", F.lower("text").alias("norm_text"), F.lower(F.element_at("forms", -1)).alias("head"),
        F.lower(F.array_join(F.slice("forms", F.lit(1), F.size("forms") - 1), " ")).alias("mods"), m_type.alias("m_type"), "led",
    )


def expand_embedded(mentions: DataFrame) -> DataFrame:
    """Led nominals of several words give their first modifier as an inner mention too."""
    inner = mentions.where("m_type = 'nominal' AND led AND mods != ''").select(
        "doc_id", (F.col("sent_id") * BASE + F.col("start_tok") + 1).alias("mention_id"), "sent_id", (F.col("start_tok") + 1).alias("start_tok"), (F.col("start_tok") + 1).alias("end_tok"),
        F.element_at(F.split("text", " "), 1).alias("text"), F.element_at(F.split("norm_text", " "), 1).alias("norm_text"), F.element_at(F.split("norm_text", " "), 1).alias("head"),
        F.lit("").alias("mods"), F.lit("nominal").alias("m_type"), F.lit(False).alias("led"),
    )
    return mentions.unionByName(inner)


def annotate(mentions: DataFrame) -> DataFrame:
    """e_type, gender, number, sem_class; null is unknown."""
    def looked(slot: int):
        pairs = [x for w, v in lex.PRONOUNS.items() if v[slot] for x in (F.lit(w), F.lit(v[slot]))]
        return F.create_map(*pairs)[F.col("norm_text")]

    org = F.regexp_like(F.col("norm_text"), F.lit("^(customer|supplier)")) | (F.col("head") == "buyer")
    place = F.regexp_like(F.col("norm_text"), F.lit("^(nation|region)_"))
    thing = F.col("head").isin(*lex.THING_HEADS)
    is_pron = F.col("m_type") == "pronoun"
    sem = F.when(is_pron, looked(2)).when(org, "org").when(place, "place").when(thing, "thing")
    known = sem.isNotNull()
    return mentions.withColumns({
        "e_type": F.when(org, "ORG").when(place, "LOC").when(thing, "OBJ"),
        "gender": F.when(is_pron, looked(0)).when(known, "neuter"),
        "number": F.when(is_pron, looked(1)).when(F.regexp_like(F.col("head"), F.lit("[a-z]s$")), "plural").otherwise("singular"),
        "sem_class": sem,
    })


def tag(sents: DataFrame, embedded: bool = False) -> DataFrame:
    """Sentences to annotated mentions."""
    found = chunk_sentences(sents)
    return annotate(expand_embedded(found) if embedded else found)


def tagger_score(system: DataFrame, key: DataFrame) -> DataFrame:
    """Heads covered and share of system heads that are key heads."""
    s = system.select("doc_id", "mention_id").distinct().withColumn("s", F.lit(1))
    k = key.select("doc_id", "mention_id").distinct().withColumn("k", F.lit(1))
    both = s.join(k, ["doc_id", "mention_id"], "full").agg(F.count("s").alias("n_system"), F.count("k").alias("n_key"), F.count_if(F.col("s").isNotNull() & F.col("k").isNotNull()).alias("n_both"))
    return both.select("n_system", "n_key", "n_both", F.round(F.try_divide(F.col("n_both").cast("double"), F.col("n_key")), 6).alias("coverage"), F.round(F.try_divide(F.col("n_both").cast("double"), F.col("n_system")), 6).alias("accuracy"))
