"""A small corpus with toxic, copied, contaminated and personal documents."""


def invented(rng, n):
    return " ".join("".join(rng.choice(["ka", "lo", "mi", "tu", "re", "po", "sa"]) for _ in range(rng.randint(1, 4))) for _ in range(n))


def planted(rng):
    bench = [("q1", invented(rng, 40))]
    docs, labels = [], []
    expect = {"toxic": set(), "clean": set(), "copies": set(), "near": set(), "contaminated": set()}
    for i in range(300):
        w = invented(rng, rng.randint(30, 120)).split()
        if i % 4 == 0:
            for _ in range(3):
                w.insert(rng.randrange(len(w)), rng.choice(["horridfool", "vilescum"]))
            expect["toxic"].add(i)
        else:
            expect["clean"].add(i)
        docs.append([i, " ".join(w)])
        labels.append((i, 1, int(i % 4 == 0)))
    for i in range(300, 310):
        docs.append([i, docs[1][1]])
        expect["copies"].add(i)
    docs.append([310, invented(rng, 20) + " " + bench[0][1]])
    expect["contaminated"].add(310)
    docs.append([311, "card 4539148803436467 " + invented(rng, 50)])
    return [(i, t, "en", "s", len(t)) for i, t in docs], labels, bench, expect
