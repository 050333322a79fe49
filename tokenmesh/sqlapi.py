"""SQL access: table functions and scalar functions registered in a session."""

from __future__ import annotations

import pandas as pd
from pyspark.sql import SparkSession
from pyspark.sql import functions as F

from tokenmesh.plans.config import Cfg


def register(spark: SparkSession) -> None:
    """``erdos_renyi(nodes, p, seed)``, ``plan_itinerary(nodes, slots, period, tokens, seed)``, ``loss_curve(samples, models)``, ``predict_proba``, ``vec_sum``, ``token_eta``, ``token_draw``."""
    @F.udtf(returnType="src int, dst int, mean_ms double")
    class ErdosRenyi:
        def eval(self, nodes: int, p: float, seed: int):
            from tokenmesh.plans.topology import network

            yield from network(Cfg(nodes=nodes, link_prob=float(p), seed=seed))[0]

    @F.udtf(returnType="token int, hop int, round int, kind string, node int, slot int, next_node int")
    class PlanItinerary:
        def eval(self, nodes: int, slots: int, period: int, tokens: int, seed: int):
            from tokenmesh.plans.topology import network
            from tokenmesh.plans.walk import routes

            cfg = Cfg(nodes=nodes, slots=slots, period=period, tokens=tokens, seed=seed, link_prob=0.5)
            for r, merges in enumerate(routes(cfg, network(cfg)[0], 0)):
                for m in merges:
                    yield r, m.hop, m.round, m.kind, m.node, m.slot, m.next_node

    @F.udtf(returnType="model_id long, rows long, loss double")
    class LossCurve:
        """Loss of every model over a table of samples: ``loss_curve(TABLE(samples) PARTITION BY ..., models => array(array(...)))`` or over the whole table."""

        def __init__(self):
            self.sums, self.n = None, 0

        def eval(self, row, models):
            import numpy as np

            if self.sums is None:
                self.sums = np.zeros(len(models))
                self.models = [np.asarray(m, float).reshape(-1, len(row["features"])) for m in models]
            x, y = np.asarray(row["features"], float), int(row["label"])
            for i, m in enumerate(self.models):
                z = m @ x
                self.sums[i] += np.log(np.exp(z - z.max()).sum()) + z.max() - z[y]
            self.n += 1

        def terminate(self):
            for i in range(0 if self.sums is None else len(self.sums)):
                yield i, self.n, float(self.sums[i] / self.n)

    @F.pandas_udf("array<double>")
    def predict_proba(features: pd.Series, model: pd.Series) -> pd.Series:
        import numpy as np

        from tokenmesh.operators.replay import softmax

        return pd.Series([softmax(np.asarray(m, float).reshape(-1, len(x)) @ np.asarray(x, float)).tolist() for x, m in zip(features, model, strict=True)])

    @F.pandas_udf("array<double>")
    def vec_sum(v: pd.Series) -> list[float]:
        import numpy as np

        return np.sum(np.vstack(v.to_numpy()), axis=0).tolist() if len(v) else []

    spark.udtf.register("erdos_renyi", ErdosRenyi)
    spark.udtf.register("plan_itinerary", PlanItinerary)
    spark.udtf.register("loss_curve", LossCurve)
    spark.udf.register("predict_proba", predict_proba)
    spark.udf.register("vec_sum", vec_sum)
    spark.sql("CREATE OR REPLACE TEMPORARY FUNCTION token_eta(t DOUBLE) RETURNS DOUBLE RETURN 1 / (10 + t / 1000)")
    spark.sql("CREATE OR REPLACE TEMPORARY FUNCTION token_draw(k STRING) RETURNS DOUBLE RETURN conv(substring(md5(k), 1, 8), 16, 10) / 4294967296D")
