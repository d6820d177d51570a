"""From syntax trees to DataFrames: interpreter, simplification, graph, derivation, rewrites, combiners, lowering."""
