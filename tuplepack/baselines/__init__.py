"""Methods to compare with: lossless writers, structure learning, trees, representative rows, clusters, components."""
