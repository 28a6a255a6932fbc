"""From normal forms to DataFrame plans."""

from tilecomp.plan.choose import Session, comp, explain

__all__ = ["Session", "comp", "explain"]
