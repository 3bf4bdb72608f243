"""The toxicity model holds more words than a small vocabulary."""

import random

import helpers as H
from pyspark.sql import functions as F

from closure_engine.llm import toxicity


def test_every_telling_word_has_a_weight(spark):
    r = random.Random(4)
    bad = [f"{a}{b}{c}" for a in "bcdfghkmnp" for b in "aeiou" for c in range(40)] * 4
    r.shuffle(bad)
    toxic = [" ".join(bad[k : k + 10]) for k in range(0, len(bad), 10)]
    clean = [" ".join(r.choice("rstvwx") + str(r.randrange(9)) for _ in range(10)) for _ in toxic]
    labels = spark.createDataFrame([(i, 1, int(i < len(toxic))) for i in range(2 * len(toxic))], "doc_id bigint, quality int, toxic int")
    model = toxicity.fit_chain(H.frame(spark, toxic + clean), labels, {"toxic": "toxic"})
    asked = ["zzzz", *sorted(set(bad))]
    scored = toxicity.score_documents(H.frame(spark, asked), model, ["doc_id"]).select("doc_id", F.element_at("__p", 1).alias("p"))
    p = {x.doc_id: x.p for x in scored.collect()}
    assert [asked[i] for i in p if i and p[i] <= p[0]] == []
