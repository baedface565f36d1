"""Feature catalogue (F01-F18): each builder gives hyperedge instances from equi-key groups or blocked pairs, never from a cross join.

Mergeable builders give (doc_id, etype, members) with members sorted; pairwise ones
(doc_id, etype, a, b, dist) with a before b.
"""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from ..functions import lexicons as lex
from .mentions import BASE

NON_PRON = "m_type IN ('name', 'nominal')"


def by_key(mentions: DataFrame, etype: str, *key: Column) -> DataFrame:
    """Mentions of one document with one key are one edge; keys with a null part match nothing."""
    named = {f"k{i}": c for i, c in enumerate(key)}
    keyed = mentions.select("doc_id", "mention_id", *[c.alias(n) for n, c in named.items()]).dropna(subset=list(named)).distinct()
    members = F.array_sort(F.collect_list("mention_id"))
    return keyed.groupBy("doc_id", *named).agg(members.alias("members")).where(F.size("members") >= 2).select("doc_id", F.lit(etype).alias("etype"), "members")


def _tokens(m: DataFrame) -> DataFrame:
    return m.where("norm_text != ''").withColumn("token", F.explode(F.split("norm_text", " ")))


def str_match_nonpron(m: DataFrame) -> DataFrame:
    """F01, with F11 in its key."""
    return by_key(m.where(NON_PRON).where("norm_text != ''"), "str_match_nonpron", F.col("norm_text"))


def str_match_typed(m: DataFrame) -> DataFrame:
    """F01 with the entity type as a conjunct (F12); an unknown type matches nothing."""
    return by_key(m.where(NON_PRON).where("norm_text != ''"), "str_match_typed", F.col("norm_text"), F.col("e_type"))


def str_match_pron(m: DataFrame) -> DataFrame:
    """F02."""
    return by_key(m.where("m_type = 'pronoun'"), "str_match_pron", F.col("norm_text"))


def alias_key() -> Column:
    """`Customer#000000861` and `Customer 861`: prefix and number without leading zeros."""
    prefix = F.regexp_extract("norm_text", "^([a-z]+)[#_ ]0*([0-9]+)$", 1)
    number = F.regexp_extract("norm_text", "^([a-z]+)[#_ ]0*([0-9]+)$", 2)
    return F.when((F.col("m_type") == "name") & (number != ""), F.concat_ws(" ", prefix, number))


def alias(m: DataFrame) -> DataFrame:
    """F03 by its number form."""
    return by_key(m, "alias", alias_key())


def alias_partial_pairs(m: DataFrame) -> DataFrame:
    """A name whose tokens are a proper part of another's; met on a shared token."""
    t = _tokens(m.where("m_type = 'name'")).select("doc_id", "mention_id", "token", "norm_text")
    b = t.select("doc_id", F.col("mention_id").alias("b"), "token", F.col("norm_text").alias("longer"))
    met = t.withColumnRenamed("mention_id", "a").join(b, ["doc_id", "token"]).where("a != b AND norm_text != longer").select("doc_id", "a", "b", "norm_text", "longer").distinct()
    part = F.size(F.array_except(F.split("norm_text", " "), F.split("longer", " "))) == 0
    return met.where(part).select("doc_id", F.lit("alias_partial").alias("etype"), F.least("a", "b").alias("a"), F.greatest("a", "b").alias("b")).distinct()


def initials() -> Column:
    return F.lower(F.array_join(F.transform(F.filter(F.split("text", " "), lambda w: F.regexp_like(w, F.lit("^[A-Z]"))), lambda w: F.substring(w, 1, 1)), ""))


def alias_acronym_pairs(m: DataFrame) -> DataFrame:
    """The initials of a name of several words are another mention."""
    full = m.where("m_type = 'name' AND norm_text LIKE '% %'").select("doc_id", F.col("mention_id").alias("a"), initials().alias("key"))
    short = m.where("m_type = 'name' AND norm_text NOT LIKE '% %'").select("doc_id", F.col("mention_id").alias("b"), F.col("norm_text").alias("key"))
    return full.where(F.length("key") >= 2).join(short, ["doc_id", "key"]).where("a != b").select("doc_id", F.lit("alias_acronym").alias("etype"), F.least("a", "b").alias("a"), F.greatest("a", "b").alias("b")).distinct()


def synonym(m: DataFrame) -> DataFrame:
    """F04 with our own synonym sets."""
    synset = F.create_map(*[F.lit(x) for pair in lex.SYNSETS.items() for x in pair])[F.col("head")]
    return by_key(m.where(NON_PRON), "synonym", synset)


def speech_hits(tokens: DataFrame, m: DataFrame, window: int = 2) -> DataFrame:
    """(doc_id, mention_id, side): mentions within ``window`` words of a verb of saying."""
    verbs = tokens.where(F.lower("form").isin(*lex.SPEECH)).select("doc_id", "sent_id", F.col("tok_id").alias("v"))
    met = m.select("doc_id", "sent_id", "mention_id", "start_tok", "end_tok").join(verbs, ["doc_id", "sent_id"])
    before = F.col("end_tok").between(F.col("v") - window, F.col("v") - 1)
    after = F.col("start_tok").between(F.col("v") + 1, F.col("v") + window)
    return met.where(before | after).select("doc_id", "mention_id", F.when(before, "before").otherwise("after").alias("side")).distinct()


def all_speak(tokens: DataFrame, m: DataFrame, by_side: bool = True) -> DataFrame:
    """F05."""
    hits = speech_hits(tokens, m)
    return by_key(hits, "all_speak", F.col("side") if by_side else F.lit("any"))


def agreement(m: DataFrame) -> DataFrame:
    """gender, number and semantic class at once; unknown matches nothing."""
    return by_key(m, "agreement", F.col("gender"), F.col("number"), F.col("sem_class"))


def partial_match(m: DataFrame) -> DataFrame:
    """F16: a shared token that is no stop word."""
    return by_key(_tokens(m.where(NON_PRON)).where(~F.col("token").isin(*lex.STOP_WORDS)), "partial_match", F.col("token"))


def pron_agree(m: DataFrame) -> DataFrame:
    """F17."""
    return by_key(m.where("m_type = 'pronoun'"), "pron_agree", F.col("gender"), F.col("number"))


def _pair(df: DataFrame, etype: str) -> DataFrame:
    return df.select("doc_id", F.lit(etype).alias("etype"), "a", "b", F.abs(F.floor(F.col("b") / BASE) - F.floor(F.col("a") / BASE)).alias("dist"))


def _with_previous(tokens: DataFrame, m: DataFrame) -> DataFrame:
    order = Window.partitionBy("doc_id", "sent_id").orderBy("start_tok", "end_tok")
    return m.select("doc_id", "sent_id", "mention_id", "start_tok", "end_tok", "led", "m_type", F.lag("mention_id").over(order).alias("p1"), F.lag("end_tok").over(order).alias("p1_end"), F.lag("start_tok").over(order).alias("p1_start"), F.lag("mention_id", 2).over(order).alias("p2"), F.lag("end_tok", 2).over(order).alias("p2_end"))


def apposition(tokens: DataFrame, m: DataFrame) -> DataFrame:
    """mention, comma, led mention, comma; of `X of Y ,` the antecedent is X."""
    near = _with_previous(tokens, m).where("led AND p1_end = start_tok - 2")
    commas = tokens.where("form = ','").select("doc_id", "sent_id", F.col("tok_id").alias("c"))
    ofs = tokens.where("lower(form) = 'of'").select("doc_id", "sent_id", (F.col("tok_id") + 1).alias("p1_start"), F.lit(True).alias("of_before"))
    both = near.join(commas, ["doc_id", "sent_id"]).where("c = start_tok - 1 OR c = end_tok + 1").groupBy("doc_id", "sent_id", "mention_id", "p1", "p1_start", "p1_end", "p2", "p2_end").agg(F.count_distinct("c").alias("n")).where("n = 2")
    chosen = both.join(ofs, ["doc_id", "sent_id", "p1_start"], "left")
    first = F.when(F.col("of_before") & (F.col("p2_end") == F.col("p1_start") - 2), F.col("p2")).otherwise(F.col("p1"))
    return _pair(chosen.select("doc_id", first.alias("a"), F.col("mention_id").alias("b")), "apposition")


def relative_pronoun(tokens: DataFrame, m: DataFrame) -> DataFrame:
    """a relative pronoun and the mention directly before it."""
    near = _with_previous(tokens, m).where("m_type = 'relative' AND p1_end = start_tok - 1")
    return _pair(near.select("doc_id", F.col("p1").alias("a"), F.col("mention_id").alias("b")), "relative_pronoun")


def _classes(column: str) -> Column:
    known = F.create_map(*[F.lit(x) for w, c in lex.CONTRASTS.items() for x in (w, f"{c}:{w}")])
    return F.filter(F.transform(F.split(column, " "), lambda w: known[w]), lambda x: x.isNotNull())


def contradict(left: Column, right: Column) -> Column:
    """Some contrast class has different values on both sides."""
    return F.exists(left, lambda x: F.exists(right, lambda y: (F.substring_index(x, ":", 1) == F.substring_index(y, ":", 1)) & (x != y)))


def head_mod_match(m: DataFrame) -> DataFrame:
    """equal heads, modifiers that don't contradict."""
    base = m.where(NON_PRON).select("doc_id", "head", "mention_id", _classes("mods").alias("cls"))
    other = base.select("doc_id", "head", F.col("mention_id").alias("b"), F.col("cls").alias("cls_b"))
    met = base.withColumnRenamed("mention_id", "a").join(other, ["doc_id", "head"]).where("a < b")
    return _pair(met.where(~contradict(F.col("cls"), F.col("cls_b"))), "head_mod_match")


def substring(m: DataFrame) -> DataFrame:
    """a text that is a run of words inside another; met on the shorter one's first word."""
    base = m.where(NON_PRON).where("norm_text != ''").select("doc_id", "mention_id", "norm_text")
    short = base.select("doc_id", F.col("mention_id").alias("s"), F.col("norm_text").alias("inner_text"), F.element_at(F.split("norm_text", " "), 1).alias("token"))
    long = _tokens(base).select("doc_id", F.col("mention_id").alias("l"), "norm_text", "token").distinct()
    inside = F.concat(F.lit(" "), "norm_text", F.lit(" ")).contains(F.concat(F.lit(" "), F.col("inner_text"), F.lit(" ")))
    met = short.join(long, ["doc_id", "token"]).where("s != l AND norm_text != inner_text").where(inside)
    return _pair(met.select("doc_id", F.least("s", "l").alias("a"), F.greatest("s", "l").alias("b")).distinct(), "substring")


def compatible_rank(m: DataFrame) -> DataFrame:
    """number of each mention among those of its document that agree with it."""
    order = Window.partitionBy("doc_id", "gender", "number", "sem_class").orderBy("mention_id")
    return m.where("gender IS NOT NULL AND number IS NOT NULL AND sem_class IS NOT NULL").select("doc_id", "mention_id", "gender", "number", "sem_class", F.row_number().over(order).alias("rank"))


def dist_agree(m: DataFrame, nearest: int = 3) -> DataFrame:
    """each mention and its nearest preceding ones that agree with it."""
    order = Window.partitionBy("doc_id", "gender", "number", "sem_class").orderBy("mention_id")
    known = m.where("gender IS NOT NULL AND number IS NOT NULL AND sem_class IS NOT NULL")
    lags = known.select("doc_id", F.col("mention_id").alias("b"), *[F.lag("mention_id", i).over(order).alias(f"l{i}") for i in range(1, nearest + 1)])
    backs = lags.select("doc_id", "b", F.explode(F.array(*[f"l{i}" for i in range(1, nearest + 1)])).alias("a"))
    return _pair(backs.where("a IS NOT NULL"), "dist_agree")


def damp(distance: Column, kind: str = "inverse", tau: float = 2.0) -> Column:
    """factor for a degree-two edge at a distance."""
    if kind == "none":
        return F.lit(1.0)
    if kind == "inverse":
        return F.lit(1.0) / (1 + distance)
    if kind == "exp":
        return F.exp(-distance / tau)
    if kind == "step":
        return F.when(distance <= tau, 1.0).otherwise(0.5)
    raise ValueError(kind)


#: name -> (mergeable, builder of (tokens, mentions)); any further relation can be registered.
REGISTRY: dict[str, tuple[bool, Callable[[DataFrame, DataFrame], DataFrame]]] = {
    "str_match_nonpron": (True, lambda t, m: str_match_nonpron(m)), "str_match_pron": (True, lambda t, m: str_match_pron(m)), "alias": (True, lambda t, m: alias(m)),
    "synonym": (True, lambda t, m: synonym(m)), "all_speak": (True, all_speak), "agreement": (True, lambda t, m: agreement(m)),
    "str_match_typed": (True, lambda t, m: str_match_typed(m)), "partial_match": (True, lambda t, m: partial_match(m)), "pron_agree": (True, lambda t, m: pron_agree(m)),
    "apposition": (False, apposition), "relative_pronoun": (False, relative_pronoun), "head_mod_match": (False, lambda t, m: head_mod_match(m)),
    "substring": (False, lambda t, m: substring(m)), "dist_agree": (False, lambda t, m: dist_agree(m)),
}
FULL = tuple(n for n in REGISTRY if n not in ("str_match_typed", "partial_match", "pron_agree", "dist_agree"))
#: The closest-first baseline's relations (1, 2, 3, 6, 7; 11 and 13 are key and weight).
CF_COMPAT = ("str_match_nonpron", "str_match_pron", "alias", "agreement", "apposition", "dist_agree")
RF_COMPAT = ("str_match_nonpron", "str_match_pron", "alias", "synonym", "agreement", "apposition", "relative_pronoun", "head_mod_match", "substring", "dist_agree")


def register(name: str, mergeable: bool, builder: Callable[[DataFrame, DataFrame], DataFrame]) -> None:
    """F18."""
    REGISTRY[name] = (mergeable, builder)


def compatible_distance(edges: DataFrame, m: DataFrame) -> DataFrame:
    """F14 for pairwise edges: dist is the number of compatible mentions between a and b; pairs that aren't known to agree keep that of sentences."""
    rank = compatible_rank(m)
    group = ["gender", "number", "sem_class"]
    a = rank.select("doc_id", F.col("mention_id").alias("a"), *[F.col(c).alias(f"a_{c}") for c in group], F.col("rank").alias("rank_a"))
    b = rank.select("doc_id", F.col("mention_id").alias("b"), *[F.col(c).alias(f"b_{c}") for c in group], F.col("rank").alias("rank_b"))
    both = edges.join(a, ["doc_id", "a"], "left").join(b, ["doc_id", "b"], "left")
    agree = F.coalesce(F.expr(" AND ".join(f"a_{c} = b_{c}" for c in group)), F.lit(False))
    return both.select("doc_id", "etype", "a", "b", F.when(agree, F.abs(F.col("rank_b") - F.col("rank_a")) - 1).otherwise(F.col("dist")).alias("dist"))


def span(members: str | Column = "members") -> Column:
    """Sentences between the first and the last mention of an edge."""
    sent = lambda c: F.floor(c / BASE)
    return sent(F.array_max(members)) - sent(F.array_min(members))


def build(tokens: DataFrame, mentions: DataFrame, names=FULL, damping: str = "inverse", distance: str = "sentences", mergeable_damping: str = "none") -> DataFrame:
    """All instances: (doc_id, etype, members, factor); factor < 1 only for damped degree-two edges, by their distance in sentences or compatible mentions.

    ``mergeable_damping`` other than none damps the mergeable edges too, by the sentences they span (B16).
    """
    out = None
    for name in names:
        mergeable, builder = REGISTRY[name]
        edges = builder(tokens, mentions)
        if mergeable:
            edges = edges.select("doc_id", "etype", "members", damp(span(), mergeable_damping).alias("factor"))
        else:
            edges = compatible_distance(edges, mentions) if distance == "compatible" else edges
            edges = edges.select("doc_id", "etype", F.array("a", "b").alias("members"), damp(F.col("dist"), damping).alias("factor"))
        out = edges if out is None else out.unionByName(edges)
    return out
