"""The methods that the engine is compared with."""
