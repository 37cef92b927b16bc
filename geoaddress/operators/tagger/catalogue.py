"""Queries of the taggers."""

from __future__ import annotations

from pyspark.sql import functions as F

from ...plans import oracles as o
from .. import metrics
from . import crf, hmm, labels, rules

_T = o.normal("text")
_PARTS = ("province || ' Province'", "city || ' City'", "district", "road", "poi_text")
_WORDS = [f"string_split({o.normal(p)}, ' ')" for p in _PARTS]
#: Gold tags by counting the words of each component.
GOLD = "SELECT addr_id, string_split({t}, ' ') AS tokens, list_concat({lists}, list_transform(range(0, len(string_split({t}, ' ')) - {n}), lambda x: 'O')) AS tags FROM addresses".format(
    t=_T,
    n=" - ".join(f"len({w})" for w in _WORDS),
    lists=", ".join(f"list_transform(range(0, len({w})), lambda x: CASE WHEN x = 0 THEN 'B-{k}' ELSE 'I-{k}' END)" for w, k in zip(_WORDS, labels.KINDS)),
)
GOLD_SPANS = "SELECT addr_id, [" + ", ".join(f"'{k}:' || {o.normal(p)}" for k, p in zip(labels.KINDS, _PARTS)) + "] AS spans FROM addresses"


def _split(tagged, train: bool):
    return tagged.filter("addr_id % 4 <> 0" if train else "addr_id % 4 = 0")


def _f1(w, model):
    gold = labels.gold(w.addresses())
    found = model.tag(_split(gold, False))
    both = labels.spans(_split(gold, False)).withColumnRenamed("spans", "gold").join(labels.spans(found).withColumnRenamed("spans", "found"), "addr_id")
    return metrics.tagging(both)


def _hmm(w):
    gold = labels.gold(w.addresses())
    moves, words = hmm.counts(_split(gold, True))
    found = hmm.decode(_split(gold, False), moves, words)
    both = labels.spans(_split(gold, False)).withColumnRenamed("spans", "gold").join(labels.spans(found).withColumnRenamed("spans", "found"), "addr_id")
    return metrics.tagging(both)


def _noisy(w, found):
    """Span scores and token accuracy on irregular texts of addresses that the tagger has not seen."""
    gold = w.labelled().filter("addr_id % 4 = 0")
    tagged = found(gold)
    both = labels.spans(gold).withColumnRenamed("spans", "gold").join(labels.spans(tagged).withColumnRenamed("spans", "found"), "addr_id")
    tags = gold.select("addr_id", F.col("tags").alias("gold")).join(tagged.select("addr_id", F.col("tags").alias("found")), "addr_id")
    return metrics.tagging(both).crossJoin(F.broadcast(metrics.token_accuracy(tags)))


def register(add) -> None:
    pick = lambda p: f"regexp_extract({_T}, '{p}', 1)"
    names = {"province": r"(\S+) province", "city": r"(\S+) city", "district": r"(district \d+)", "road": r"(road \d+)", "poi": r"(?:road \d+ |city district \d+ )?(\S+ \S+ (?:tower|market|school|garden))"}
    add("rule_tags", lambda w: rules.components(w.view("noisy_addresses")), "SELECT addr_id, " + ", ".join(f"{pick(p)} AS {n}" for n, p in names.items()) + " FROM noisy_addresses")
    add("gazetteer_tags", lambda w: rules.gazetteer(w.addresses(), w.view("places").select(F.col("poi_name").alias("name"))),
        f"SELECT addr_id, name AS poi FROM (SELECT addr_id, name, row_number() OVER (PARTITION BY addr_id ORDER BY length(name) DESC, name DESC) AS rk FROM addresses JOIN (SELECT DISTINCT {o.normal('poi_name')} AS name FROM places) n ON contains({_T}, name)) WHERE rk = 1")
    add("gold_tags", lambda w: labels.gold(w.addresses()), GOLD)
    add("span_assembly", lambda w: labels.spans(labels.gold(w.addresses())), GOLD_SPANS)
    add("hmm_transitions", lambda w: hmm.counts(labels.gold(w.addresses()))[0], "SELECT prev, tag, count(*) AS n FROM (SELECT unnest(list_concat(['^'], tags[1:len(tags) - 1])) AS prev, unnest(tags) AS tag FROM gold) GROUP BY prev, tag", gold=GOLD)
    add("hmm_emissions", lambda w: hmm.counts(labels.gold(w.addresses()))[1], "SELECT tag, token, count(*) AS n FROM (SELECT unnest(tags) AS tag, regexp_replace(unnest(tokens), '\\d+', '0', 'g') AS token FROM gold) GROUP BY tag, token", gold=GOLD)
    add("hmm_decode", _hmm)
    add("crf_decode", lambda w: _f1(w, crf.fit(_split(labels.gold(w.addresses()), True))))
    # The recurrent encoder is trained in one place on ``sample`` rows, a documented bound.
    add("crf_lstm_decode", lambda w: _f1(w, crf.fit(_split(labels.gold(w.addresses()), True), "lstm3", epochs=2, sample=250)))
    add("crf_noisy", lambda w: _noisy(w, lambda gold: crf.tag_distinct(w.tagger(), gold)))
    add("hmm_noisy", lambda w: _noisy(w, lambda gold: hmm.decode(gold, *hmm.counts(w.labelled().filter("addr_id % 4 <> 0")))))
    add("tagging_f1", lambda w: metrics.tagging(_gazetteer_spans(w)),
        "SELECT n_gold, n_found, n_both, round(n_both / n_found, 6) AS precision, round(n_both / n_gold, 6) AS recall, round(2 * (n_both / n_found) * (n_both / n_gold) / (n_both / n_found + n_both / n_gold), 6) AS f1 FROM (SELECT count(*) AS n_gold, count(name) AS n_found, count(*) FILTER (name = p) AS n_both FROM (SELECT a.addr_id, " + o.normal("poi_text") + " AS p, g.name FROM addresses a LEFT JOIN gz g ON g.addr_id = a.addr_id))",
        gz=f"SELECT addr_id, name FROM (SELECT addr_id, name, row_number() OVER (PARTITION BY addr_id ORDER BY length(name) DESC, name DESC) AS rk FROM addresses JOIN (SELECT DISTINCT {o.normal('poi_name')} AS name FROM places) n ON contains({_T}, name)) WHERE rk = 1")


def _gazetteer_spans(w):
    from ...functions.text import normalised

    found = rules.gazetteer(w.addresses(), w.view("places").select(F.col("poi_name").alias("name")))
    none = F.array().cast("array<string>")
    return w.addresses().select("addr_id", F.array(normalised("poi_text")).alias("gold")).join(found, "addr_id", "left").withColumn("found", F.when(F.col("poi").isNotNull(), F.array("poi")).otherwise(none))
