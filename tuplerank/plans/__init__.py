"""SQL doors to retrieval and checks of physical plans."""

from tuplerank.plans.inspect import plan_text, pushed_filters, read_columns
from tuplerank.plans.sqlapi import create_topk_view, register_udtfs

__all__ = ["create_topk_view", "plan_text", "pushed_filters", "read_columns", "register_udtfs"]
