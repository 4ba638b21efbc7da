"""Physical-plan helpers: stored tables, size-checked joins, plan inspection."""

from skeletoncc.plans.inspect import plan_text, plan_counts
from skeletoncc.plans.joins import join_cells
from skeletoncc.plans.store import discard, materialize, shared_dir

__all__ = ["discard", "join_cells", "materialize", "plan_counts", "plan_text", "shared_dir"]
