import random

import numpy as np
from pyspark.sql import functions as F

from tidemine.llm import language_models


def test_quantiles_are_exact(spark):
    rnd = random.Random(3)
    for n in (1, 2, 999, 3000):
        own = [rnd.choice([rnd.random(), 0.25, 7.0]) for _ in range(n)]
        df = spark.createDataFrame([(x,) for x in own], "x double")
        for share in (0.5, 0.999):
            assert abs(language_models.quantile(df, "x", share) - np.quantile(own, share)) < 1e-12


def test_all_training_texts_set_the_bound_and_the_temperature(spark):
    rnd = random.Random(4)
    words = {"en": "the house of a river and many stones".split(), "de": "das haus am fluss und viele steine".split()}
    rows = [(i, " ".join(rnd.choices(words[lang], k=rnd.randint(1, 9))), lang) for i in range(2600) for lang in [rnd.choice(["en", "de"])]]
    models = language_models.train(spark.createDataFrame(rows, "doc_id bigint, text string, lang string"), F.lit(True))
    entropy, _ = models.cross_entropies([t for _, t, _ in rows])
    best = entropy.min(1)
    assert abs(models.reject_above - np.quantile(best, 0.999) * language_models.REJECT_RATIO) < 1e-6
    own = entropy[np.arange(len(rows)), [models.langs.index(x) for *_, x in rows]]
    loss = {t: np.mean(np.log(np.exp(-(entropy - best[:, None]) * t).sum(1)) + (own - best) * t) for t in language_models.TEMPERATURES}
    assert models.temperature == min(loss, key=loss.get)
