"""Training-data operators: ten corpus operators that run beside the forecasting engine.

Nothing outside this subpackage imports it; ``registry`` lists its queries.
"""
