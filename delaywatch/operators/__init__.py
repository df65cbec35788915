"""The methods: from readings to levels, edges, delays, clusters, selections and diagrams."""
