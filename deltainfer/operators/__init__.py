"""Steps of a layer: aggregation, events, increments, transforms."""
