import inspect

from patterngrow.llm import toxicity


def test_bound_of_the_labelled_sample():
    assert inspect.signature(toxicity.train).parameters["most_labelled"].default == 10_000


def test_chain_equals_a_plain_recomputation(spark):
    """Folds, held-out inputs and the later model, recomputed with dense matrices and plain loops."""
    import numpy as np

    from patterngrow.llm import toxicity as tx

    rng = np.random.default_rng(4)
    names = np.sort(rng.integers(1, 1 << 63, 60, dtype=np.uint64))
    described, marked = [], []
    for _ in range(300):
        junk, bad = rng.random() < 0.4, rng.random() < 0.3
        chance = np.full(60, 0.15)
        chance[:8] += 0.5 * junk
        chance[8:16] += 0.5 * bad
        described.append((names[rng.random(60) < chance], rng.random(tx.SHARES)))
        marked.append((int(junk), int(bad)))
    marked, folds = np.array(marked), np.arange(300) % 5
    chain = tx.train_chain(described, marked, folds, ("junk", "bad"), 5, 50)

    has = np.array([[w in set(words.tolist()) for w in names.tolist()] for words, _ in described])
    shares = np.stack([s for _, s in described])

    def fit(rows, dense, y):
        r, c = np.nonzero(has[rows])
        return tx.fit(r, c, names, dense[rows], y[rows].astype(float), 50)

    def predict(model, dense):
        columns = [names.tolist().index(w) for w in model.words.tolist()]
        z = has[:, columns] @ model.weights + ((dense - model.means) / model.scales) @ model.dense + model.intercept
        return 1 / (1 + np.exp(-z))

    held = np.zeros(300)
    for f in range(5):
        held[folds == f] = predict(fit(folds != f, shares, marked[:, 0]), shares)[folds == f]
    everyone = np.ones(300, dtype=bool)
    first = predict(fit(everyone, shares, marked[:, 0]), shares)
    # the later model learns from held-out probabilities, and at use gets those of the final earlier model
    second = predict(fit(everyone, np.column_stack([shares, held]), marked[:, 1]), np.column_stack([shares, first]))
    got = chain.probabilities(described)
    assert np.allclose(got[:, 0], first, atol=1e-9) and np.allclose(got[:, 1], second, atol=1e-9)
    assert len(chain.models[1].dense) == tx.SHARES + 1


def test_clashing_name(spark):
    from patterngrow.llm import toxicity as tx

    docs = spark.createDataFrame([(1, "some words", 0.5), (2, None, None)], "doc_id long, text string, probabilities double")
    labels = spark.createDataFrame([], "doc_id long, quality int, toxic int")
    scored = tx.score(docs, tx.train(docs, labels))
    assert scored.columns == ["doc_id", "text", "probabilities", "probabilities_0"] and scored.count() == 2
