import random

from gridjoin.llm import near_copies, quality


def test_group_of_copies_leaves_one(spark):
    """Equal and edited copies of a text on one host pass the line rule, so near-dedup keeps one; a line of many different texts is still cut."""
    rng = random.Random(8)
    text = lambda: "\n".join(" ".join(f"w{rng.randrange(5000)}" for _ in range(12)) for _ in range(10))
    copied, near = text(), text().split("\n")
    line = "subscribe to our newsletter for more stories like this one today"
    docs = [copied] * 30 + ["\n".join([*near[:9], f"{near[9]} {k}"]) for k in range(25)] + [f"{line}\n{text()}" for _ in range(20)]
    df = spark.createDataFrame([(i, t, "host") for i, t in enumerate(docs)], "doc_id bigint, text string, source string")
    assert quality.clean(df).where("doc_id < 55").count() == 0
    cleaned = quality.clean(df, copies_once=True)
    rows = {r.doc_id: r.text for r in cleaned.collect()}
    assert len(rows) == 75 and all(rows[i] == docs[i] for i in range(55)) and not any(line in t for t in rows.values())
    assert sorted(r.doc_id for r in near_copies.keep_one(cleaned).collect()) == [0, 30, *range(55, 75)]
