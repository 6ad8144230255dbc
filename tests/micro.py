"""A graph of eight topics in five periods, small enough to be worked out by hand."""

NODES = {"z0": 0, "a1": 1, "b1": 1, "c2": 2, "d2": 2, "e3": 3, "f3": 3, "g4": 4}
ID = {n: p * 2**32 + i for i, (n, p) in enumerate(NODES.items())}
NAME = {v: k for k, v in ID.items()}
EDGES = {"z0-a1": 0.6, "a1-c2": 0.8, "b1-c2": 0.5, "b1-d2": 0.6, "c2-e3": 0.7, "c2-f3": 0.4, "d2-f3": 0.9, "e3-g4": 0.3, "f3-g4": 0.6}
FAR = {"z0-c2": 0.5, "z0-e3": 0.3, "a1-e3": 0.6, "a1-f3": 0.4, "a1-g4": 0.1, "b1-e3": 0.2, "b1-f3": 0.5, "c2-g4": 0.3, "d2-g4": 0.4}
LABELS = {"z0": "x", "a1": "x,y", "b1": "y,u", "c2": "x,y,v", "d2": "u,v", "e3": "x,q", "f3": "u,q", "g4": "q,v"}
BETAS = [0.3, 0.5, 0.7]


def tables(spark):
    """graph, sim, labels, topics."""
    rows = lambda d: [(ID[k[:2]], ID[k[3:]], v) for k, v in d.items()]
    graph = spark.createDataFrame(rows(EDGES), "t1 long, t2 long, sim double")
    sim = spark.createDataFrame(rows(EDGES | FAR), "t1 long, t2 long, sim double")
    labels = spark.createDataFrame([(ID[n], v.split(",")) for n, v in LABELS.items()], "topic_id long, labels array<string>")
    return graph, sim, labels, labels.select("topic_id")
