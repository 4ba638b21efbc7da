"""Tables in the shared folder; the operators use the engine's own."""

from skeletoncc.plans.store import materialize, shared_dir

__all__ = ["materialize", "shared_dir"]
