"""Hand-made and random trees for tests."""

import random

ELEMENTS = "term string, doc_id long, start_pos long, end_pos long, depth int"
WORDS = "term string, doc_id long, pos long, depth int"


def number(tree, doc_id=1, rows=None, at=None, depth=0):
    """Postings of a nested ``(name, [children or words])`` tree."""
    rows, at = ([], []) if rows is None else rows, at or [0]
    name, children = tree
    at[0] += 1
    start = at[0]
    for child in children:
        if isinstance(child, str):
            at[0] += 1
            rows[1].append((child, doc_id, at[0], depth + 1))
        else:
            number(child, doc_id, rows, at, depth + 1)
    at[0] += 1
    rows[0].append((name, doc_id, start, at[0], depth))
    return rows


def random_trees(seed=5, docs=60, names="abcde", words="uvwxyz"):
    """Seeded self-nesting trees with empty elements and skewed words."""
    rng = random.Random(seed)

    def grow(depth):
        kids = []
        for _ in range(rng.randint(0, 5)):
            if depth < 6 and rng.random() < 0.5:
                kids.append(grow(depth + 1))
            else:
                kids.append(words[min(int(rng.paretovariate(1.0)) - 1, len(words) - 1)])
        return (rng.choice(names), kids)

    rows = ([], [])
    for doc in range(docs):
        number(grow(0), doc, rows)
    return rows


def index(spark, rows):
    from spanjoin.operators.encode import Index

    return Index(spark.createDataFrame(rows[0], ELEMENTS), spark.createDataFrame(rows[1], WORDS))
