"""Physical strategies: how sketches are built, aligned, compared in bulk and chosen."""
