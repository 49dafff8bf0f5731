"""derivex: derivation graphs of model inferences, kept in DataFrames, and what can be explained from them."""
