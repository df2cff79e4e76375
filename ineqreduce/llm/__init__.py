"""Training-data operators: ten document operators built beside the join reducer.

Nothing outside this subpackage imports it; ``__spark_entry__`` adds its queries
when it can be imported.
"""
