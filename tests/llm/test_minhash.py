import random

from meshlake.llm import graph, minhash

from .brute import components


def run(spark, rows, schema="doc_id long, text string"):
    return {r.doc_id: (r.n_shingles, r.component_id, r.kept) for r in minhash.near_duplicates(spark.createDataFrame(rows, schema)).collect()}


def noisy(words, rng, share):
    return [rng.choice(["red", "blue", "green"]) + str(rng.randrange(999)) if rng.random() < share else w for w in words]


def test_equals_brute_force(spark):
    rng, rows = random.Random(5), []
    for g in range(40):
        base = [f"w{rng.randrange(500)}" for _ in range(rng.choice([3, 8, 40, 200, 1200]))]
        for _ in range(rng.choice([1, 1, 2, 12])):
            rows.append((len(rows) * 3 % 1009, " ".join(noisy(base, rng, rng.choice([0, 0.005, 0.02, 0.05, 0.08])))))
    rows += [(2000, None), (2001, ""), (2002, " \n"), (2003, "One"), (2004, "one"), (2005, "One two")]
    assert {k: v[:2] for k, v in run(spark, rows).items() if v[0]} == {k: v for k, v in components(rows).items() if v[0]}


def test_table_of_documents(spark):
    docs = spark.read.parquet("/root/testdata/sf0.01/documents.parquet")
    want = components([(r.doc_id, r.text) for r in docs.select("doc_id", "text").collect()])
    got = {r.doc_id: (r.n_shingles, r.component_id) for r in minhash.near_duplicates(docs).collect()}
    assert got == want


def test_edges_of_the_input(spark):
    rows = [(None, "a b c d e f"), (1, "a b c d e f"), (1, "a b c d e f"), (3, "A B c d e f"), (4, None)]
    df = spark.createDataFrame([(*r, 1, 2) for r in rows], "doc_id long, text string, n long, component_id long")
    got = sorted((tuple(r) for r in minhash.near_duplicates(df).collect()), key=str)
    assert got == sorted([(1, 2, 1, True), (1, 2, 1, True), (3, 2, 1, False), (4, 0, 4, True), (None, 2, None, True)], key=str)
    assert minhash.near_duplicates(df.limit(0)).count() == 0


def test_components_of_paths_and_hubs(spark):
    edges = [(i, i + 1) for i in range(1, 40)] + [(100, 100 + i) for i in range(1, 60)] + [(7, 7), (None, 3)]
    got = {r.node: r.component for r in graph.connected_components(spark.createDataFrame(edges, "a long, b long")).collect()}
    assert got == {**{i: 1 for i in range(1, 41)}, **{100 + i: 100 for i in range(60)}}
