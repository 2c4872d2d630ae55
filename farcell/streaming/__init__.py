"""Live hulls, standing queries and windowed censuses."""
