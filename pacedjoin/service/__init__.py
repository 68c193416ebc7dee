"""What a running join service needs around the operator."""
