"""Fair-share (Shapley) valuation engine on PySpark."""
