"""Relations, layouts on disk and generated spans."""
