import random

from gapseq.llm import containment


def test_item_inside_one_repeated_word(spark):
    """A word over and over gives a shingle over and over, which must not take the places of a sketch."""
    r = random.Random(5)
    word = lambda: "".join(r.choices("abcdefghij", k=7))
    items = [(k, " ".join(word() for _ in range(15))) for k in range(300)] + [(300, " ".join(word() for _ in range(59)))]
    docs = [(k, f"{w} " * 200 + t + f" {w}" * 200) for k, t in items for w in [word()]]
    found = containment.contained(spark.createDataFrame(docs, "doc_id int, text string"), spark.createDataFrame(items, "item_id int, text string"), containment.lowest_values)
    assert {x._id: [h.item for h in x.hits] for x in found.select("_id", "hits").collect()} == {k: [k] for k, _ in items}
