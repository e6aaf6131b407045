"""Server-side operators. Nothing here may see a plaintext query or a key."""
