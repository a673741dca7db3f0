"""The methods as DataFrame operators; every frame is keyed by region_id."""
