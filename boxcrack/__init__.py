"""Range queries over boxes in many dimensions, with an index that the queries build as they go."""
