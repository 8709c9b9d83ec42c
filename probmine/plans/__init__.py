"""Engine choice, plan checks and shared-folder helpers."""
