"""Event streams: windows, late data, stateful relays, edge ingestion."""
