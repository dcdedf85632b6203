"""Trees: growing, pruning, classifying, measuring."""
