"""Reading, generating and writing uncertain objects."""
