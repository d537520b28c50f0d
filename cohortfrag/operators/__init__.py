"""The methods, their variants and baselines, and the operators around them."""

from . import answering, baselines, clustering, costs, fragments, layout, relational, similarity, taxonomy

__all__ = ["answering", "baselines", "clustering", "costs", "fragments", "layout", "relational", "similarity", "taxonomy"]
