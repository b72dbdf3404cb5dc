import random

from coverage_rewriter.llm.common import SLOTS, by_bitmap, connected_components, slot_bitmap


def test_bitmap_keeps_exactly_the_slots_that_occur(spark):
    slots = [0, 1, 63, 64, 127, 5000, SLOTS - 1]
    some = spark.createDataFrame([(s,) for s in slots * 3], "slot int")
    every = spark.range(SLOTS).selectExpr("int(id) AS slot", "id AS x")
    bitmap = slot_bitmap(some)
    assert sorted(r.slot for r in by_bitmap(every, bitmap).collect()) == slots
    assert by_bitmap(every, bitmap, hit=False).count() == SLOTS - len(slots)
    assert by_bitmap(every, slot_bitmap(some.limit(0))).count() == 0


def test_components_against_union_find(spark):
    r = random.Random(6)
    edges = [(r.randrange(300), r.randrange(300)) for _ in range(220)] + [(1000, n) for n in range(1001, 1200)] + [(7, 7)]
    root = {}

    def find(x):
        root.setdefault(x, x)
        while root[x] != x:
            x = root[x]
        return x

    for a, b in edges:
        if a != b:
            a, b = find(a), find(b)
            root[max(a, b)] = min(a, b)
    got = {x.node: x.root for x in connected_components(spark.createDataFrame(edges, "u long, v long")).collect()}
    assert got == {x: find(x) for x in root}
    assert connected_components(spark.createDataFrame([], "u long, v long")).collect() == []
