"""Likelihood order without a global sequence, for replays with known labels.

Which pairs the probability order asks splits by entity: a matching pair is asked exactly when it is in its entity's
spanning forest of the most probable pairs, and a no-pair between two entities depends on those two forests alone. So entities, then
pairs of entities, run side by side.
"""

from __future__ import annotations

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from recallfirst.kernels.ordering import Run

ASKED = "u long, v long, ppm long, label boolean"
FOREST = f"{ASKED}, entity_u long, entity_v long"


def _asked(pdf: pd.DataFrame) -> pd.DataFrame:
    r = Run(*[pdf[c].to_numpy() for c in ("u", "v", "ppm", "entity_u", "entity_v")], ask="best_pair")
    r.by_edges(1)
    out = pd.DataFrame([(x[3], x[4], x[8], x[5]) for x in r.rows], columns=["u", "v", "ppm", "label"])
    return out.astype({"u": np.int64, "v": np.int64, "ppm": np.int64, "label": bool})


def _forest(pdf: pd.DataFrame) -> pd.DataFrame:
    entity = pdf["entity_u"].iloc[0]
    return _asked(pdf).assign(entity_u=entity, entity_v=entity)


def likelihood_set(pairs: DataFrame) -> DataFrame:
    """(u, v, ppm, label): exactly the pairs the likelihood order asks; its sequence is ppm descending, then u, v."""
    rows = pairs.select("u", "v", "ppm", "entity_u", "entity_v")
    own = rows.filter("entity_u = entity_v").groupBy("entity_u").applyInPandas(_forest, FOREST)  # keeps its entity: all pairs are not met again
    forest = own.select("u", "v", "ppm", "label")
    no = rows.filter("entity_u <> entity_v").withColumns({"ea": F.least("entity_u", "entity_v"), "eb": F.greatest("entity_u", "entity_v")})
    meet = no.select("ea", "eb").distinct()
    sent = meet.select(F.explode(F.array("ea", "eb")).alias("entity_u"), "ea", "eb").join(own, "entity_u")
    both = no.select("ea", "eb", "u", "v", "ppm", "entity_u", "entity_v").unionByName(sent.select("ea", "eb", "u", "v", "ppm", "entity_u", "entity_v"))
    asked = both.groupBy("ea", "eb").applyInPandas(_asked, ASKED).filter("not label")
    return forest.unionByName(asked)
