"""One call from baskets to a publication."""

from __future__ import annotations

import time
from dataclasses import dataclass, field

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .model import BasketSet
from .operators import band, group, nearest, order, split
from .operators.publish import publish, publish_generalized
from .store import written

METHODS = ("gray", "band", "given", "random", "nn_exact", "nn_lsh", "split_permute", "split_generalize", "deal_permute", "single_group")


@dataclass
class Publication:
    assignment: DataFrame
    pub_qid: DataFrame
    pub_sens: DataFrame
    seconds: dict[str, float] = field(default_factory=dict)
    work: dict[str, int] = field(default_factory=dict)


def anonymize(bs: BasketSet, p: int, method: str = "gray", **options) -> Publication:
    """Groups the baskets so that no sensitive item has over one in p of a group, and publishes them.

    ``options`` go to the method: item_order and seed for orders, alpha, mode,
    block_rows, on_reject and scan for the window pass, width, tables, seed,
    seed_order, on_reject and batch for neighbours, score for splits, root and degree_mode for the band.
    With ``split_generalize`` the ordinary items are published generalized:
    ``pub_qid`` has (group_id, item, state, group_size) instead of rows.
    """
    baskets, seconds, work = written(bs.baskets, "in"), {}, {}
    began = time.time()
    if method in ("gray", "band", "given", "random"):
        window = {k: options.pop(k) for k in ("alpha", "mode", "block_rows", "on_reject", "scan", "pool_residual") if k in options}
        seed = options.get("seed", 0) if method == "random" else options.pop("seed", 0)
        ranked = order.re_ranked(baskets, bs.items, options.pop("item_order", "support_desc"), seed)
        made = {"gray": order.order_gray, "band": band.order_band, "given": order.order_given, "random": order.order_random}[method]
        ordered = written(made(ranked, **options), "ordered")
        seconds["order"] = time.time() - began
        assignment = group.group_window(ordered, p, **window)
    elif method == "nn_exact":
        assignment, work = nearest.nn_exact(baskets, p, **options)
    elif method == "nn_lsh":
        n_items = bs.items.where("not is_sensitive").count()
        assignment, work = nearest.nn_lsh(baskets, p, n_items, **options)
    elif method in ("split_permute", "split_generalize"):
        assignment = split.split_groups(baskets, p, **options)
    elif method == "deal_permute":
        assignment = group.deal_permute(baskets, p, **options)
    elif method == "single_group":
        assignment = group.single_group(baskets)
    else:
        raise ValueError(f"unknown method {method}; there are {', '.join(METHODS)}")
    assignment = written(assignment, "assignment")
    seconds["group"] = time.time() - began - seconds.get("order", 0.0)
    pub_qid, pub_sens = publish(baskets, assignment)
    if method == "split_generalize":
        pub_qid = publish_generalized(baskets, assignment).select("group_id", "item", "state", F.col("n").alias("group_size"))
    return Publication(assignment, pub_qid, pub_sens, seconds, work)
