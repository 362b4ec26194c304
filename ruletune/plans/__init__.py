"""Rules, objectives, searches, models and experiments: what runs on the driver and decides plans."""
