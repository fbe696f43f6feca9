"""Training-data operators for very large text collections.

Nothing outside this subpackage imports it; ``fuzzygram.llm.registry`` lists its driver-visible queries.
"""
