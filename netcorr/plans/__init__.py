"""Plan building: method choice, iteration, lineage cutting."""
