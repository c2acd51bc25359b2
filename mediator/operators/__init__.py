"""DataFrame operators: similarity join, constrained clustering, synopses, quality functions."""
